"""Byte-level BPE encoding and decoding with a two-tier lookup over flat arrays.

Texts of a slice are one array of bytes. Character classes give the borders of all pre-tokens at
once; every pre-token is a key of four 64-bit words and its length. Tier 1: a minimal perfect hash
over the vocabulary, probed for all pre-tokens together, resolves those that are tokens themselves.
Tier 2: a miss is merged with a heap over a doubly linked list of bytes, least rank first and
leftmost among equals; which ids merge into which is a table made from the vocabulary. Decoding is
one gather from the tokens' bytes, in the same pass if asked for.

Memory is bounded by bytes: slices hold about `MOST` bytes of text, a longer text is worked off in
windows cut at pre-token borders, and misses are remembered in a table of fixed size (those of many
ids up to `MEMO_BYTES`, counted at every new one, so also inside a text). What must be held whole are a row's own text and ids, and
the longest stretch of one pre-token that no cut can part (two neighbouring bytes that no token
holds side by side are a cut, as no merge crosses them).

Defined results: a null text encodes like an empty one (no ids); any other column is carried only
if named in `keep`; repeated rows give repeated results; an empty table gives an empty one.
"""

from __future__ import annotations

import base64
import heapq
from collections.abc import Iterator
from itertools import chain

import numpy as np
import pyarrow as pa
import regex
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from issuetext.llm.arrays import flat_text, slices, spread

#: Bytes of text that are worked on at once.
MOST = 1 << 20
#: Places of recent misses, and how many ids one holds: 66 bytes each, 69 MB in all.
SLOTS, WIDE = 1 << 20, 8
#: Bytes of other remembered misses, counted with what Python needs to hold them, before a worker starts afresh.
MEMO_BYTES = 12 << 20
#: What an entry takes beside its own bytes: two objects' heads and its share of the table.
ENTRY = 250
#: Bytes that stand in a key's words; longer pre-tokens are looked up one by one.
KEY = 32
#: Bytes of a pre-token from which it is cut, where possible, before it is merged.
LONG = 4096

_LETTER, _NUMBER, _BLANK = 1, 2, 3
_U = np.uint64
_MIX = [_U(x) for x in (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0xD6E8FEB86659FD93, 0xA0761D6478BD642F)]
_STEP, _TURN, _WORD = 0x9E3779B97F4A7C15, 0xD6E8FEB86659FD93, (1 << 64) - 1
_MASKS = np.array([(1 << 8 * n) - 1 for n in range(8)] + [(1 << 64) - 1], np.uint64)
#: What the pattern of the public vocabularies takes after an apostrophe.
_SUFFIXES = ("s", "t", "re", "ve", "m", "ll", "d")
#: Fixed value: the pattern that pre_token_borders() evaluates on classes; any other goes through `regex`.
CLASS_PATTERN = r"""'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"""


def character_classes() -> np.ndarray:
    """Letter, number, white space or other (0) of every code point."""
    out = np.zeros(0x110000, np.uint8)
    every = "".join(map(chr, (*range(0xD800), *range(0xE000, 0x110000))))
    for code, name in ((_LETTER, "L"), (_NUMBER, "N"), (_BLANK, "White_Space")):
        for run in regex.finditer(rf"\p{{{name}}}+", every):
            out[[ord(c) for c in run[0]]] = code
    return out


def code_points(data: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(code point, first byte's place) of every character of valid UTF-8."""
    if not len(data) or data.max() < 128:
        return data.astype(np.uint32), np.arange(len(data))
    at = np.flatnonzero((data & 0xC0) != 0x80)
    code = data[at].astype(np.uint32)
    wide = np.flatnonzero(code >= 0xC0)
    lead, p = code[wide], at[wide]
    size = 2 + (lead >= 0xE0) + (lead >= 0xF0)
    value = lead & np.where(size == 2, 0x1F, np.where(size == 3, 0x0F, 0x07)).astype(np.uint32)
    for n in range(1, 4):
        more = size > n
        value[more] = value[more] << 6 | (data[p[more] + n] & 0x3F)
    code[wide] = value
    return code, at


def pre_token_borders(data: np.ndarray, offsets: np.ndarray, classes: np.ndarray) -> np.ndarray:
    """First bytes of all pre-tokens of CLASS_PATTERN; texts, that must not be empty, are parted at offsets."""
    code, at = code_points(data)
    n = len(code)
    kind = classes[code]
    head = np.zeros(n + 1, bool)
    head[np.searchsorted(at, offsets[:-1])] = True
    head[n] = True
    blank = kind == _BLANK
    start = head[:-1].copy()
    inner = ~head[1:-1]  # the character and the one before it are of one text
    changed = kind[1:] != kind[:-1]
    start[1:] |= inner & changed & ~(blank[:-1] & (code[:-1] == 32))
    # white space gives its last character to what follows, or apart from it
    start[:-1] |= blank[:-1] & ~blank[1:] & inner
    quote = np.flatnonzero(start & (code == 39))
    if len(quote):
        padded = np.concatenate([code, np.zeros(3, np.uint32)])
        ends = np.concatenate([head, np.ones(3, bool)])
        open_ = np.ones(len(quote), bool)
        for suffix in _SUFFIXES:
            fits = open_.copy()
            for k, c in enumerate(suffix, 1):
                fits &= (padded[quote + k] == ord(c)) & ~ends[quote + k]
            hit = quote[fits]
            open_ &= ~fits
            start[hit + 1] = False
            after = hit + len(suffix) + 1
            start[after[after < n]] = True
    return at[start]


class Keys:
    """Pre-tokens as four 64-bit words (zero beyond the end), length and hash, made from flat bytes."""

    def __init__(self, data: np.ndarray, start: np.ndarray, size: np.ndarray):
        padded = np.concatenate([data, np.zeros(KEY + 8, np.uint8)])
        words = np.ndarray((len(data) + KEY + 1,), "<u8", padded, 0, (1,))
        self.size, self.words = size, []
        h = size.astype(np.uint64) * _MIX[4]
        for k in range(KEY // 8):
            w = np.zeros(len(start), np.uint64)
            some = np.flatnonzero(size > 8 * k) if k else slice(None)
            w[some] = words[start[some] + 8 * k] & _MASKS[np.minimum(size[some] - 8 * k, 8)]
            self.words.append(w)
            h ^= w * _MIX[k]
            h = (h ^ (h >> _U(29))) * _MIX[(k + 1) % 4]
        self.hash = h ^ (h >> _U(32))

    def same(self, own: np.ndarray, other: Keys, theirs: np.ndarray) -> np.ndarray:
        """Whether own[i] and the other's theirs[i] agree in length and words."""
        out = self.size[own] == other.size[theirs]
        for w, v in zip(self.words, other.words, strict=True):
            out &= w[own] == v[theirs]
        return out


def joined(parts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """Flat bytes and offsets."""
    return np.frombuffer(b"".join(parts), np.uint8), np.cumsum([0, *map(len, parts)], dtype=np.int64)


class PerfectHash:
    """Minimal perfect hash by hash and displace: n keys on n slots, one probe a lookup."""

    def __init__(self, keys: list[bytes]):
        self.n = len(keys)
        self.data, self.offsets = joined(keys)
        self.keys = Keys(self.data, self.offsets[:-1], np.diff(self.offsets))
        for i in np.flatnonzero(self.keys.size > KEY).tolist():
            self.keys.hash[i] = xxhash.xxh64_intdigest(keys[i])
        self.buckets = max(1, self.n // 3)
        hashes = self.keys.hash.tolist()
        members: list[list[int]] = [[] for _ in range(self.buckets)]
        for i, h in enumerate(hashes):
            members[h % self.buckets].append(i)
        shift, slot = [0] * self.buckets, [-1] * self.n
        for b in sorted(range(self.buckets), key=lambda b: -len(members[b])):
            own = members[b]
            if len(own) < 2:
                break
            d = 1
            while True:
                at = {self._place(hashes[i], d) for i in own}
                if len(at) == len(own) and all(slot[s] < 0 for s in at):
                    break
                d += 1
            shift[b] = d
            for i in own:
                slot[self._place(hashes[i], d)] = i
        free = (s for s in range(self.n) if slot[s] < 0)
        for b in range(self.buckets):
            if len(members[b]) == 1:  # a lone key takes any free slot, named directly
                s = next(free)
                slot[s], shift[b] = members[b][0], -1 - s
        self.shift, self.slot = np.array(shift, np.int64), np.array(slot, np.int64)

    def _place(self, h: int, d: int) -> int:
        return (((h ^ d * _STEP & _WORD) * _TURN & _WORD) >> 32) % self.n

    def find(self, key: bytes) -> int:
        """Index of key among the keys, or -1."""
        one = Keys(np.frombuffer(key, np.uint8), np.zeros(1, np.int64), np.array([len(key)]))
        if len(key) > KEY:
            one.hash[0] = xxhash.xxh64_intdigest(key)
        i = int(self.find_all(one)[0])
        if i >= 0 and len(key) > KEY and bytes(self.data[self.offsets[i] : self.offsets[i + 1]]) != key:
            return -1
        return i

    def find_all(self, asked: Keys) -> np.ndarray:
        """Index of each key whose length and words are held, or -1."""
        if not self.n:
            return np.full(len(asked.hash), -1)
        h = asked.hash
        d = self.shift[(h % _U(self.buckets)).astype(np.int64)]
        far = ((h ^ np.maximum(d, 0).astype(np.uint64) * _U(_STEP)) * _U(_TURN)) >> _U(32)
        i = self.slot[np.where(d < 0, -1 - d, (far % _U(self.n)).astype(np.int64))]
        return np.where(asked.same(np.arange(len(h)), self.keys, i), i, -1)


class Recent:
    """Ids of misses met before, in a table of fixed size: a newer miss takes the place of an older one."""

    def __init__(self):
        self.words = [np.zeros(SLOTS, np.uint64) for _ in range(KEY // 8)]
        self.size, self.count = np.zeros(SLOTS, np.uint8), np.zeros(SLOTS, np.uint8)
        self.ids = np.zeros((SLOTS, WIDE), np.uint32)

    def find_all(self, keys: Keys, own: np.ndarray) -> np.ndarray:
        """Places of keys' members own, or -1."""
        slot = (keys.hash[own] % _U(SLOTS)).astype(np.int64)
        return np.where(keys.same(own, self, slot), slot, -1)

    def add(self, keys: Keys, own: np.ndarray, count: np.ndarray, begin: np.ndarray, pool: np.ndarray) -> None:
        """Take keys' members own that are short enough, with count[i] ids of pool from begin[i]."""
        fits = np.flatnonzero((keys.size[own] <= KEY) & (count <= WIDE))
        slot, pick = np.unique(keys.hash[own[fits]] % _U(SLOTS), return_index=True)
        slot, pick = slot.astype(np.int64), fits[pick]
        for w, v in zip(self.words, keys.words, strict=True):
            w[slot] = v[own[pick]]
        self.size[slot], self.count[slot] = keys.size[own[pick]], count[pick]
        row = np.repeat(slot, count[pick])
        self.ids[row, spread(np.zeros(len(pick), np.int64), count[pick])] = pool[spread(begin[pick], count[pick])]


class Codec:
    """Texts to ids and back over one vocabulary; remembers the ids of misses."""

    def __init__(self, ranks: dict[bytes, int], pattern: str):
        self.table = PerfectHash(list(ranks))
        self.rank = np.array(list(ranks.values()), np.uint32)
        by_rank = sorted((r, t) for t, r in ranks.items())
        self.size = by_rank[-1][0] + 1
        tokens = [b""] * self.size
        for r, t in by_rank:
            tokens[r] = t
        self.known = np.zeros(self.size, bool)
        self.known[self.rank] = True
        self.token_data, self.token_offsets = joined(tokens)
        self.single = np.array([ranks[bytes([b])] for b in range(256)])
        self.double = np.array([[ranks.get(bytes([a, b]), -1) for b in range(256)] for a in range(256)], np.int64)
        halves = [(t[:c], t[c:], r) for t, r in ranks.items() for c in range(1, len(t))]
        pairs = [(ranks[a] * self.size + ranks[b], r) for a, b, r in halves if a in ranks and b in ranks]
        self.pair_keys, self.pair_ranks = (np.array(x, np.int64) for x in zip(*pairs, strict=True)) if pairs else (np.zeros(0, np.int64),) * 2
        beside = {t[i : i + 2] for t in ranks for i in range(len(t) - 1)}
        self.beside = np.zeros((256, 256), bool)
        for a, b in beside:
            self.beside[a, b] = True
        # the library's \s is the property; Python's also takes the separators 1C to 1F
        self.pattern = pattern.replace(r"\s", r"\p{White_Space}").replace(r"\S", r"\P{White_Space}")
        self.classes = character_classes() if pattern == CLASS_PATTERN else None
        self._ready()

    def _ready(self) -> None:
        self.pairs = dict(zip(self.pair_keys.tolist(), self.pair_ranks.tolist(), strict=True))
        self.memo: dict[bytes, list[int]] = {}
        self.memo_bytes = 0
        self.recent = Recent()

    def __getstate__(self) -> dict:
        return {k: v for k, v in self.__dict__.items() if k not in ("pairs", "memo", "memo_bytes", "recent")}

    def __setstate__(self, state: dict) -> None:
        self.__dict__.update(state)
        self._ready()

    def merge(self, raws: list[bytes]) -> list[list[int]]:
        """Tier 2: ids of pre-tokens that are no tokens. First ids and pair ranks come from tables, for all at once."""
        flat, ends = joined(raws)
        first = self.single[flat].tolist()
        rank = np.full(len(flat), -1, np.int64)
        rank[:-1] = self.double[flat[:-1], flat[1:]]
        rank[ends[1:] - 1] = -1
        place = np.arange(len(flat)) - np.repeat(ends[:-1], np.diff(ends))
        pairs = np.where(rank < 0, -1, rank << 32 | place).tolist()
        out = []
        for raw, a, b in zip(raws, ends[:-1].tolist(), ends[1:].tolist(), strict=True):
            if b - a <= LONG:
                out.append(self._merged(first[a:b], pairs[a:b]))
                continue
            own = np.frombuffer(raw, np.uint8)
            cuts = [0, *(np.flatnonzero(~self.beside[own[:-1], own[1:]]) + 1).tolist(), len(raw)]
            parts = []
            for c, d in zip(cuts, cuts[1:], strict=False):
                parts += self._merged(first[a + c : a + d], [e - c if e >= 0 else -1 for e in pairs[a + c : a + d - 1]] + [-1])
            out.append(parts)
        return out

    def _merged(self, ids: list[int], best: list[int]) -> list[int]:
        """Ids in a doubly linked list by start byte (-1: merged away), a heap of rank and place.

        best has the heap's entry for every place, or -1: an entry that is no longer there is stale.
        """
        size, pair, n = self.size, self.pairs.get, len(ids)
        after, before = list(range(1, n + 1)), list(range(-1, n - 1))
        heap = [e for e in best if e >= 0]
        heapq.heapify(heap)
        while heap:
            entry = heapq.heappop(heap)
            i = entry & 0xFFFFFFFF
            if best[i] != entry:
                continue
            rank, j, h = entry >> 32, after[i], before[i]
            k = after[j]
            ids[i], ids[j], best[i], best[j], after[i] = rank, -1, -1, -1, k
            if k < n:
                before[k] = i
                if (r := pair(rank * size + ids[k], -1)) >= 0:
                    best[i] = e = r << 32 | i
                    heapq.heappush(heap, e)
            if h >= 0:
                best[h] = e = r << 32 | h if (r := pair(ids[h] * size + rank, -1)) >= 0 else -1
                if e >= 0:
                    heapq.heappush(heap, e)
        return [x for x in ids if x >= 0]

    def resolved(self, raws: list[bytes]) -> list[list[int]]:
        """Ids of distinct pre-tokens that neither the table of short keys nor the recent ones resolved."""
        found: list[list[int] | None] = [None] * len(raws)
        for n, raw in enumerate(raws):
            if len(raw) > WIDE:  # else it is short enough for the table of recent ones
                found[n] = self.memo.get(raw)
            if len(raw) > KEY and found[n] is None and (whole := self.table.find(raw)) >= 0:
                found[n] = [int(self.rank[whole])]
        new = [n for n, ids in enumerate(found) if ids is None]
        for n, ids in zip(new, self.merge([raws[n] for n in new]) if new else [], strict=True):
            found[n] = ids
            if len(raws[n]) > KEY or len(ids) > WIDE:
                self.remember(raws[n], ids)
        return found

    def remember(self, raw: bytes, ids: list[int]) -> None:
        cost = len(raw) + 40 * len(ids) + ENTRY
        if self.memo_bytes + cost > MEMO_BYTES:
            self.memo.clear()
            self.memo_bytes = 0
        if cost <= MEMO_BYTES:
            self.memo[raw] = ids
            self.memo_bytes += cost

    def borders(self, data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(first byte, length) of all pre-tokens of the texts between offsets, none of them empty."""
        if self.classes is not None:
            start = pre_token_borders(data, offsets, self.classes)
            return start, np.diff(start, append=len(data))
        found = []
        for a, b in zip(offsets[:-1].tolist(), offsets[1:].tolist(), strict=True):
            text = bytes(data[a:b]).decode()
            place = np.cumsum([0, *(len(c.encode()) for c in text)]) + a
            found += [(place[m.start()], place[m.end()] - place[m.start()]) for m in regex.finditer(self.pattern, text) if m[0]]
        return tuple(np.array(found, np.int64).reshape(-1, 2).T)

    def encode_flat(self, data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(ids of all texts, offsets of each text's ids)."""
        full = np.flatnonzero(np.diff(offsets))
        if not len(full):
            return np.zeros(0, "<u4"), np.zeros(len(offsets), np.int64)
        start, size = self.borders(data, np.append(offsets[full], offsets[-1]))
        keys = Keys(data, start, size)
        at = self.table.find_all(keys)
        at[size > KEY] = -1
        count = np.ones(len(start), np.int64)
        lost = np.flatnonzero(at < 0)
        slot = self.recent.find_all(keys, lost)
        again, slot = lost[slot >= 0], slot[slot >= 0]
        count[again] = self.recent.count[slot]
        again_ids = self.recent.ids[slot][np.arange(WIDE) < count[again][:, None]]
        lost = np.setdiff1d(lost, again, assume_unique=True)
        _, first, which = np.unique(keys.hash[lost], return_index=True, return_inverse=True)
        alone = (size[lost] > KEY) | ~keys.same(lost, keys, lost[first][which])  # by themselves: long, or of a shared hash
        which[alone] = len(first) + np.arange(int(alone.sum()))
        chosen = np.concatenate([lost[first], lost[alone]])
        made = self.resolved([data[a : a + n].tobytes() for a, n in zip(start[chosen].tolist(), size[chosen].tolist(), strict=True)])
        sizes = np.fromiter(map(len, made), np.int64, len(made))
        pool = np.fromiter(chain.from_iterable(made), "<u4", int(sizes.sum()))
        begin = np.cumsum(sizes) - sizes
        self.recent.add(keys, chosen, sizes, begin, pool)
        count[lost] = sizes[which]
        place = np.concatenate([[0], np.cumsum(count)])
        ids = np.empty(int(place[-1]), "<u4")
        hit = np.flatnonzero(at >= 0)
        ids[place[hit]] = self.rank[at[hit]]
        ids[spread(place[again], count[again])] = again_ids
        ids[spread(place[lost], count[lost])] = pool[spread(begin[which], count[lost])]
        return ids, place[np.searchsorted(start, offsets)]

    def windows(self, data: np.ndarray) -> Iterator[tuple[int, int]]:
        """Stretches of one text, of about MOST bytes, that begin and end at pre-token borders."""
        low, wide, total = 0, MOST, len(data)
        while total - low > wide and self.classes is not None:
            high = low + wide
            while data[high] & 0xC0 == 0x80:
                high -= 1
            start = pre_token_borders(data[low:high], np.array([0, high - low]), self.classes)
            # borders are right but near the end, where the characters that follow are not seen
            right = start[(start > 0) & (start < high - low - 16)]
            if not len(right):
                wide *= 2
                continue
            yield low, low + int(right[-1])
            low, wide = low + int(right[-1]), MOST
        yield low, total

    def encode_column(self, column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """(ids of all texts, offsets of each text's ids); null is empty."""
        data, offsets = flat_text(column)
        if len(column) > 1 or len(data) <= 2 * MOST:
            return self.encode_flat(data, offsets)
        ids = np.concatenate([self.encode_flat(data[a:b], np.array([0, b - a]))[0] for a, b in self.windows(data)])
        return ids, np.array([0, len(ids)])

    def decode_flat(self, ids: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(bytes of all texts, offsets of each text's bytes)."""
        if len(ids) and not (ids.max() < self.size and self.known[ids].all()):
            raise ValueError("an id is not in the vocabulary")
        begin = self.token_offsets[ids]
        size = self.token_offsets[ids + np.uint32(1)] - begin
        ends = np.concatenate([[0], np.cumsum(size)])
        data = np.empty(int(ends[-1]), np.uint8)
        for low in range(0, len(ids), MOST):
            part = slice(low, low + MOST)
            data[ends[low] : ends[min(low + MOST, len(ids))]] = self.token_data[spread(begin[part], size[part])]
        return data, ends[offsets]

    def encode(self, text: str | None) -> np.ndarray:
        return self.encode_column(pa.array([text], pa.string()))[0]

    def decode(self, ids) -> bytes:
        own = np.asarray(ids, np.uint32)
        return self.decode_flat(own, np.array([0, len(own)]))[0].tobytes()


def load_codec(ranks_path: str, pattern: str) -> Codec:
    """Codec of a rank file: base64 token, blank, rank on each line."""
    with open(ranks_path, "rb") as lines:
        pairs = [line.split() for line in lines if line.strip()]
    return Codec({base64.b64decode(t): int(r) for t, r in pairs}, pattern)


def encode_documents(
    docs: DataFrame, codec: Codec, text: str = "text", keep: tuple[str, ...] = ("doc_id",), decoded: bool = False
) -> DataFrame:
    """keep + (n_tokens LONG, ids BINARY: little-endian unsigned 32-bit ids) for every row.

    With decoded, the ids are decoded again in the same pass, as a last column decoded BINARY. The
    codec is broadcast; its size is that of the vocabulary file, whatever the corpus.
    """
    made = [T.StructField("n_tokens", T.LongType()), T.StructField("ids", T.BinaryType())]
    made += [T.StructField("decoded", T.BinaryType())] if decoded else []

    def step(own: Codec, column: pa.Array) -> list[pa.Array]:
        ids, ends = own.encode_column(column)
        out = [pa.array(np.diff(ends), pa.int64()), _binary(ids.view(np.uint8), ends * 4)]
        return [*out, _binary(*own.decode_flat(ids, ends))] if decoded else out

    return _mapped(docs, codec, text, keep, made, step)


def decode_documents(encoded: DataFrame, codec: Codec, ids: str = "ids", keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """keep + (decoded BINARY) for every row; null ids decode to no bytes."""

    def step(own: Codec, column: pa.Array) -> list[pa.Array]:
        parts = [b or b"" for b in column.to_pylist()]
        flat, ends = joined(parts)
        return [_binary(*own.decode_flat(flat.view("<u4"), ends // 4))]

    return _mapped(encoded, codec, ids, keep, [T.StructField("decoded", T.BinaryType())], step)


def _binary(data: np.ndarray, offsets: np.ndarray) -> pa.Array:
    places = pa.py_buffer(offsets.astype(np.int32))
    return pa.Array.from_buffers(pa.binary(), len(offsets) - 1, [None, places, pa.py_buffer(np.ascontiguousarray(data))])


def _mapped(df: DataFrame, codec: Codec, source: str, keep: tuple[str, ...], made: list[T.StructField], step) -> DataFrame:
    shared = df.sparkSession.sparkContext.broadcast(codec)
    kept = df.select(*[F.col(f"`{c}`") for c in keep], F.col(f"`{source}`").alias("__in"))
    schema = T.StructType([*[f for f in kept.schema.fields if f.name != "__in"], *made])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch, "__in", MOST):
                columns = [*[part.column(c) for c in keep], *step(shared.value, part.column("__in"))]
                yield pa.RecordBatch.from_arrays(columns, names=schema.names)

    return kept.mapInArrow(run, schema)
