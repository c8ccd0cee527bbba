"""DuckDB SQL of the shared intermediate results, as named common table expressions.

sql() takes a query and puts in front of it the expressions it names, and those they name.
"""

from __future__ import annotations

import re

from issuetext.functions.porter import stem
from issuetext.plans.cartridges import ALERT, ALERT_HARD, CLOSED_CLASS, REQUEST, REQUEST_NOISY, Cartridge
from issuetext.sources.feeds import ACTIONS, PHRASES

SPECIALS = r"[^\p{L}\p{N}_]+"
ID = "CAST('0x' || substr(md5({0}), 1, 15) AS BIGINT)"


def quoted(words) -> str:
    return ", ".join("'" + w.replace("'", "''") + "'" for w in words)


def _case(pairs, otherwise: str = "NULL") -> str:
    return "CASE " + " ".join(f"WHEN {c} THEN {v}" for c, v in pairs) + f" ELSE {otherwise} END"


_SEV = "CASE WHEN value >= 110 THEN 'critical' WHEN value >= 35 THEN 'high' ELSE 'warning' END"
_NONE = "CAST(NULL AS VARCHAR)"

_ALERT_BASE = f"""SELECT *, CASE WHEN k < 50 THEN 0 WHEN k < 75 THEN 1 WHEN k < 90 THEN 2 ELSE 3 END AS bucket, {_SEV} AS severity
FROM (SELECT *, CAST(json_extract_string(props, '$.k') AS INTEGER) AS k FROM events)"""

_ALERT_PHRASE = _case([(f"event_type = '{t}' AND bucket = {b}", f"'{p}'") for t, ps in PHRASES.items() for b, p in enumerate(ps)])


def _alert_feed(feed: str, phrase: str, forms: tuple[str, str, str], truth: str) -> str:
    return f"""SELECT CAST(event_id AS VARCHAR) AS ticket_id, '{feed}' AS feed, 'system' AS kind, 'en' AS lang, ts AS opened_at,
 'srv' || user_id AS origin, severity, 'monitoring' AS category, event_type AS type, {_NONE} AS item, {_NONE} AS summary,
 CASE WHEN event_id % 11 = 10 THEN 'srv' || user_id || 'x - srv' || k || 'z' WHEN event_id % 3 = 0 THEN {forms[0]}
      WHEN event_id % 3 = 1 THEN {forms[1]} ELSE {forms[2]} END AS description, {truth} AS truth
FROM (SELECT *, {phrase} AS phrase FROM alert_base)"""


_STAMP = "strftime(ts, '%Y-%m-%d %H:%M:%S')"

_REQUEST_BASE = """SELECT *, act_base || CASE l_suppkey % 3 WHEN 0 THEN '' WHEN 1 THEN 'ed' ELSE 'ing' END AS act,
 CASE WHEN l_orderkey % 7 = 0 AND length(noun) >= 4 THEN substr(noun, 1, 1) || substr(noun, 3) ELSE noun END AS said
FROM (SELECT *, split_part(p_name, ' ', 1) AS adj, split_part(p_name, ' ', 2) AS noun, {base} AS act_base, {canon} AS canon
      FROM lineitem JOIN part ON l_partkey = p_partkey JOIN orders ON l_orderkey = o_orderkey)""".format(
    base=_case([(f"l_returnflag = '{f}' AND l_linenumber % 3 = {n}", f"'{w}'") for f, ws in ACTIONS.items() for n, w in enumerate(ws)]),
    canon=_case([(f"l_returnflag = '{f}'", f"'{ws[0]}'") for f, ws in ACTIONS.items()]),
)

_REQUEST = """SELECT md5(concat_ws('|', l_orderkey, l_linenumber, l_partkey, l_suppkey, CAST(round(l_extendedprice * 100) AS BIGINT),
   strftime(l_shipdate, '%Y-%m-%d'))) AS ticket_id, 'request' AS feed, 'user' AS kind, 'en' AS lang, o_orderdate AS opened_at,
 'supplier' || l_suppkey AS origin, o_orderpriority AS severity, 'parts' AS category, p_type AS type, p_brand AS item, noun AS summary,
 CASE WHEN l_orderkey % 13 = 0 THEN 'REQ-' || l_orderkey || ' REQ-' || l_partkey
      WHEN l_orderkey % 5 = 0 THEN 'please ' || act || ' the ' || adj || ' ' || said || ' for order ' || l_orderkey
      WHEN l_orderkey % 5 = 1 THEN 'need to ' || act || ' ' || adj || ' ' || said
      WHEN l_orderkey % 5 = 2 THEN adj || ' ' || said || ' ' || act || ' not working since morning @ 10.0.' || (l_partkey % 256) || '.' || (l_suppkey % 256)
      WHEN l_orderkey % 5 = 3 THEN 'unable to ' || act || ' ' || said || ' REQ-' || l_orderkey
      ELSE 'user reports ' || said || ' ' || act || ' problem, ' || adj END AS description, canon || '#' || noun AS truth
FROM request_base"""


def _prose(feed: str, ident: str, source: str, description: str, **columns: str) -> str:
    get = lambda c, other=_NONE: columns.get(c, other)
    return f"""SELECT {ident} AS ticket_id, '{feed}' AS feed, 'user' AS kind, {get("lang")} AS lang, CAST(NULL AS TIMESTAMP) AS opened_at,
 {get("origin")} AS origin, {_NONE} AS severity, {get("category")} AS category, {get("type")} AS type, {_NONE} AS item, {_NONE} AS summary,
 {description} AS description, {get("truth")} AS truth FROM {source}"""


def included(token: str, c: Cartridge) -> str:
    return f"regexp_full_match(lower({token}), '{c.include_regex()}')"


def parts(text: str, c: Cartridge, fold: bool = True) -> str:
    """Parts of a text: included tokens whole, the others cut."""
    bare, text = "rtrim(t, '.,;:!?')", f"coalesce({text}, '')"
    return f"""list_filter(flatten(list_transform(list_filter(regexp_split_to_array({f"lower({text})" if fold else text}, '\\s+'), lambda t: t <> ''),
 lambda t: CASE WHEN {included(bare, c)} THEN [{bare}] ELSE regexp_split_to_array(t, '{SPECIALS}') END)), lambda p: p <> '')"""


def kept(c: Cartridge, p: str = "p") -> str:
    known = f"{p} IN ({quoted(sorted(c.dictionary))})" if c.dictionary else "false"
    out = f"({known} OR {included('p', c)})"
    return out + (f" AND {p} NOT IN ({quoted(sorted(c.exclude))})" if c.exclude else "")


def prepared(feed: str, c: Cartridge) -> str:
    hit = f"len(list_filter(parts, lambda p: p IN ({quoted(sorted(c.exclude))}))) > 0" if c.exclude else "false"
    return f"""SELECT * EXCLUDE (parts), array_to_string(words, ' ') AS clean, len(words) AS n_words,
 len(list_filter(words, lambda p: {included("p", c)})) > 0 AS hit_include, {hit} AS hit_exclude
FROM (SELECT *, list_filter(parts, lambda p: {kept(c)}) AS words FROM (SELECT *, {parts("description", c)} AS parts FROM {feed}))"""


def distinct(prep: str) -> str:
    return f"""SELECT {ID.format("clean")} AS desc_id, clean, string_split(clean, ' ') AS words, count(*) AS n_tickets
FROM {prep} WHERE clean <> '' GROUP BY clean"""


def catalog(c: Cartridge) -> str:
    rows = ", ".join(
        f"({i.item_id}, '{i.name}', '{i.action}', '{i.object}', [{quoted([i.action, *i.action_syn])}], [{quoted([i.object, *i.object_syn])}])" for i in c.catalog
    )
    return f"SELECT CAST(item_id AS BIGINT) AS item_id, name, action, object, acts, objs FROM (VALUES {rows}) AS v(item_id, name, action, object, acts, objs)"


def mapping(desc: str, cat: str) -> str:
    phrase = "len(list_filter(string_split(t, ' '), lambda w: NOT list_contains(words, w))) = 0"
    fits = " AND ".join(f"len(list_filter({side}, lambda t: {phrase})) > 0" for side in ("acts", "objs"))
    return f"SELECT desc_id, item_id FROM {desc} JOIN {cat} ON {fits}"


def stems(words) -> str:
    return "SELECT * FROM (VALUES " + ", ".join(f"('{w}', '{stem(w)}')" for w in sorted(words)) + ") AS v(word, stem)"


def mapping_by_stem(desc: str, cat: str, stem_table: str) -> str:
    """Catalog mapping of one-word actions and objects on stems."""
    return f"""SELECT DISTINCT a.desc_id, a.item_id FROM
 (SELECT w.desc_id, t.item_id FROM {desc}_stem_words w JOIN (SELECT item_id, coalesce(s.stem, x) AS stem FROM (SELECT item_id, unnest(acts) AS x FROM {cat}) LEFT JOIN {stem_table} s ON s.word = x) t USING (stem)) a
 JOIN (SELECT w.desc_id, t.item_id FROM {desc}_stem_words w JOIN (SELECT item_id, coalesce(s.stem, x) AS stem FROM (SELECT item_id, unnest(objs) AS x FROM {cat}) LEFT JOIN {stem_table} s ON s.word = x) t USING (stem)) o
 ON a.desc_id = o.desc_id AND a.item_id = o.item_id"""


def sets(desc: str) -> str:
    return f"SELECT desc_id, n, unnest(s) AS word FROM (SELECT desc_id, list_distinct(words) AS s, len(list_distinct(words)) AS n FROM {desc})"


def pairs(set_table: str) -> str:
    return f"""SELECT a, b, common, x, y, 2.0 * common / (x + y) AS dice FROM
 (SELECT l.desc_id AS a, r.desc_id AS b, l.n AS x, r.n AS y, count(*) AS common FROM {set_table} l JOIN {set_table} r USING (word)
  WHERE l.desc_id < r.desc_id GROUP BY ALL)"""


def edges(pair_table: str, num: int, den: int) -> str:
    return f"SELECT a, b, common, dice FROM {pair_table} WHERE 2 * common * {den} >= {num} * (x + y)"


def components(desc: str, edge_table: str) -> str:
    """Least reachable id of every description. Used with RECURSIVE."""
    return f"""SELECT desc_id, min(r) AS group_id FROM {edge_table}_reach GROUP BY desc_id"""


def reach(desc: str, edge_table: str) -> str:
    return f"""SELECT desc_id, desc_id AS r FROM {desc} UNION
 SELECT e.b, c.r FROM {edge_table}_reach c JOIN (SELECT a, b FROM {edge_table} UNION ALL SELECT b, a FROM {edge_table}) e ON c.desc_id = e.a"""


def vertices(desc: str, edge_table: str) -> str:
    """Descriptions in order of id, with their neighbours."""
    return f"""SELECT desc_id AS v, row_number() OVER (ORDER BY desc_id) AS nth, coalesce(near, CAST([] AS BIGINT[])) AS near FROM {desc} LEFT JOIN
 (SELECT v AS desc_id, list(w) AS near FROM (SELECT a AS v, b AS w FROM {edge_table} UNION ALL SELECT b, a FROM {edge_table}) GROUP BY v) USING (desc_id)"""


def clique_families(edge_table: str) -> str:
    """The family of maximal cliques among the first nth vertices; a new vertex joins what it neighbours of each."""
    return f"""SELECT CAST(0 AS BIGINT) AS nth, CAST([[]] AS BIGINT[][]) AS family UNION ALL
 SELECT nth, list_filter(family, lambda m: len(list_filter(family, lambda o: len(o) > len(m) AND list_has_all(o, m))) = 0) FROM
 (SELECT s.nth + 1 AS nth, list_distinct(list_concat(list_filter(s.family, lambda m: NOT list_has_all(x.near, m)),
   list_transform(s.family, lambda m: list_append(list_filter(m, lambda u: list_contains(x.near, u)), x.v)))) AS family
  FROM {edge_table}_family_steps s JOIN {edge_table}_vertex x ON x.nth = s.nth + 1)"""


def clique_removals(edge_table: str) -> str:
    """The largest clique (ties: the least list) free of what was taken before; one row a step."""
    return f"""SELECT 0 AS step, CAST([] AS BIGINT[]) AS used, CAST(NULL AS BIGINT[]) AS m UNION ALL
 SELECT step + 1, used || m, m FROM (SELECT s.step, s.used, x.rest AS m, row_number() OVER (ORDER BY len(x.rest) DESC, x.rest) AS rn FROM {edge_table}_taken_steps s,
  LATERAL (SELECT list_filter(m, lambda u: NOT list_contains(s.used, u)) AS rest FROM {edge_table}_maximal) x WHERE len(x.rest) > 0) WHERE rn = 1"""


def clique_groups(edge_table: str) -> str:
    return f"SELECT unnest(m) AS desc_id, list_min(m) AS group_id FROM {edge_table}_taken_steps WHERE m IS NOT NULL"


def label_parts(name: str, groups: str, desc: str) -> dict[str, str]:
    """Common words, modal positions and labels of groups (group_id, desc_id)."""
    return {
        f"{name}_at": f"""SELECT group_id, desc_id, word, min(p) AS p, any_value(n_tickets) AS n_tickets FROM
 (SELECT g.group_id, g.desc_id, n_tickets, unnest(d.words) AS word, generate_subscripts(d.words, 1) AS p FROM {groups} g JOIN {desc} d USING (desc_id)) GROUP BY group_id, desc_id, word""",
        f"{name}_size": f"SELECT group_id, count(*) AS size FROM {groups} GROUP BY group_id",
        f"{name}_common": f"SELECT group_id, word, count(*) AS n, any_value(size) AS size FROM {name}_at JOIN {name}_size USING (group_id) GROUP BY group_id, word",
        f"{name}_mode": f"""SELECT group_id, word, p AS position, mean FROM (SELECT group_id, word, p, n,
 sum(p * n) OVER (PARTITION BY group_id, word) * 1.0 / sum(n) OVER (PARTITION BY group_id, word) AS mean,
 row_number() OVER (PARTITION BY group_id, word ORDER BY n DESC, p) AS rn FROM (SELECT group_id, word, p, count(*) AS n FROM {name}_at GROUP BY ALL)) WHERE rn = 1""",
        f"{name}_label": f"""SELECT s.group_id, string_agg(word, ' ' ORDER BY position, round(mean, 9), word) AS label, count(word) AS n_words
 FROM {name}_size s LEFT JOIN (SELECT * FROM {name}_common JOIN {name}_mode USING (group_id, word) WHERE n = size) c USING (group_id) GROUP BY s.group_id""",
    }


def graph(desc: str, pair_table: str, num: int, den: int, name: str) -> dict[str, str]:
    """Threshold graph, its components, cliques and labels under a common name."""
    out = {
        name: edges(pair_table, num, den),
        f"{name}_reach": reach(desc, name),
        f"{name}_comp": components(desc, name),
        f"{name}_vertex": vertices(desc, name),
        f"{name}_family_steps": clique_families(name),
        f"{name}_maximal": f"SELECT unnest(arg_max(family, nth)) AS m FROM {name}_family_steps",
        f"{name}_taken_steps": clique_removals(name),
        f"{name}_groups": clique_groups(name),
    }
    return out | label_parts(f"{name}_l", f"{name}_groups", desc)


_FUNCTION_WORDS = quoted(CLOSED_CLASS)


def keyword_parts(name: str, desc: str, k: int = 15, max_n: int = 4, support: int = 3) -> dict[str, str]:
    """Frequencies, ranks, tags and the levels of n-gram growth over a table of descriptions."""
    out = {
        f"{name}_set": f"SELECT desc_id, n_tickets, unnest(list_distinct(words)) AS word FROM {desc}",
        f"{name}_freq": f"SELECT word, count(*) AS freq FROM {name}_set GROUP BY word",
        f"{name}_rank": f"SELECT word, freq, row_number() OVER (ORDER BY freq DESC, word) AS rank FROM {name}_freq WHERE word NOT IN ({_FUNCTION_WORDS})",
        f"{name}_tags": f"SELECT word, desc_id FROM {name}_set JOIN {name}_rank USING (word) WHERE rank <= {k}",
        f"{name}_pool": f"SELECT desc_id, word FROM {name}_set WHERE word NOT IN ({_FUNCTION_WORDS})",
        f"{name}_g1": f"SELECT DISTINCT desc_id, [word] AS gram FROM {name}_tags",
    }
    final = []
    for level in range(2, max_n + 1):
        s = f"{name}_g{level - 1}"
        out |= {
            f"{name}_o{level}": f"SELECT s.desc_id, s.gram, p.word, list_sort(list_append(s.gram, p.word)) AS nxt FROM {s} s JOIN {name}_pool p USING (desc_id) WHERE NOT list_contains(s.gram, p.word)",
            f"{name}_b{level}": f"""SELECT desc_id, gram, nxt FROM (SELECT o.*, row_number() OVER (PARTITION BY o.desc_id, o.gram ORDER BY support DESC, o.word) AS rn
 FROM {name}_o{level} o JOIN (SELECT nxt, count(DISTINCT desc_id) AS support FROM {name}_o{level} GROUP BY nxt) USING (nxt) WHERE support >= {support}) WHERE rn = 1""",
            f"{name}_f{level}": f"SELECT s.desc_id, s.gram FROM {s} s LEFT JOIN {name}_b{level} b ON s.desc_id = b.desc_id AND s.gram = b.gram WHERE b.nxt IS NULL",
            f"{name}_g{level}": f"SELECT DISTINCT desc_id, nxt AS gram FROM {name}_b{level}",
        }
        final.append(f"SELECT desc_id, gram FROM {name}_f{level}")
        upto = " UNION ALL ".join([*final, f"SELECT desc_id, gram FROM {name}_g{level}"])
        out[f"{name}_grams{level if level < max_n else ''}"] = f"SELECT DISTINCT desc_id, gram FROM ({upto})"
    out[f"{name}_grams1"] = f"SELECT desc_id, gram FROM {name}_g1"
    grams = f"{name}_grams"
    out |= {
        f"{name}_sizes": f"SELECT gram, count(DISTINCT desc_id) AS size FROM {grams} GROUP BY gram",
        f"{name}_best": f"""SELECT desc_id, gram FROM (SELECT desc_id, gram, row_number() OVER (PARTITION BY desc_id ORDER BY len(gram) DESC, size DESC, array_to_string(gram, ' ')) AS rn
 FROM {grams} JOIN {name}_sizes USING (gram)) WHERE rn = 1""",
    }
    lab = label_parts(f"{name}_n", f"{name}_members", desc)
    out |= {f"{name}_members": f"SELECT array_to_string(gram, ' ') AS group_id, desc_id FROM {grams}"} | {k: v for k, v in lab.items() if not k.endswith(("_common", "_label", "_size"))}
    out[f"{name}_labels"] = f"""SELECT group_id AS gram, string_agg(word, ' ' ORDER BY position, round(mean, 9), word) AS label
 FROM (SELECT DISTINCT array_to_string(gram, ' ') AS group_id, unnest(gram) AS word FROM {grams}) JOIN {name}_n_mode USING (group_id, word) GROUP BY group_id"""
    return out


_WORDS = REQUEST.dictionary | REQUEST.include


def prose(feed: str, least: int) -> dict[str, str]:
    split = f"list_filter(regexp_split_to_array(lower(description), '{SPECIALS}'), lambda p: p <> '')"
    return {
        f"{feed}_dict": f"SELECT word, count(*) AS n_tickets FROM (SELECT unnest(list_distinct({split})) AS word FROM {feed}) GROUP BY word HAVING count(*) >= {least}",
        f"{feed}_prep": f"""SELECT f.*, coalesce(words, CAST([] AS VARCHAR[])) AS words, coalesce(array_to_string(words, ' '), '') AS clean, coalesce(len(words), 0) AS n_words FROM {feed} f LEFT JOIN
 (SELECT ticket_id, list(word ORDER BY pos) AS words FROM (SELECT ticket_id, unnest(w) AS word, generate_subscripts(w, 1) AS pos FROM (SELECT ticket_id, {split} AS w FROM {feed})) JOIN {feed}_dict USING (word) GROUP BY ticket_id) USING (ticket_id)""",
        f"{feed}_desc": distinct(f"{feed}_prep"),
        f"{feed}_sets": sets(f"{feed}_desc"),
        f"{feed}_pairs": pairs(f"{feed}_sets"),
    } | keyword_parts(feed, f"{feed}_desc")


TABLES: dict[str, str] = {
    "alert_base": _ALERT_BASE,
    "alert": _alert_feed(
        "alert", _ALERT_PHRASE,
        ("'Monitor alert on srv' || user_id || 'x: /export/home ' || phrase",
         f"'Monitor ' || severity || ' alert on srv' || user_id || 'x at ' || {_STAMP} || ' for ' || phrase || ' ' || k || '%'",
         "'alert Monitor node=srv' || user_id || 'x key=' || k || ': ' || phrase || ' ' || severity"),
        "event_type || '#' || bucket"),
    "alert_hard": _alert_feed(
        "alert_hard", "event_type",
        ("'Monitor alert on srv' || user_id || 'x: /export/home ' || event_type || ' rate is ' || severity",
         f"'Monitor ' || severity || ' alert on srv' || user_id || 'x at ' || {_STAMP} || ' for ' || event_type || ' ' || event_type || 'Rate_Alarm ' || k || '% used'",
         "'alert Monitor node=srv' || user_id || 'x key=' || k || ' msg=sev' || k || ' ' || event_type || ' rate ' || severity"),
        "event_type || '#' || severity"),
    "request_base": _REQUEST_BASE,
    "request": _REQUEST,
    "first_line": _prose("first_line", "CAST(doc_id AS VARCHAR)", "(SELECT *, split_part(text, chr(10), 1) AS line FROM documents WHERE lang = 'en')", "line",
                         lang="lang", origin="source", category="lang", type="source", truth="line"),
    "short_line": _prose("short_line", "doc_id || ':' || (pos - 1)",
                         "(SELECT doc_id, lang, source, unnest(l) AS line, generate_subscripts(l, 1) AS pos FROM (SELECT *, string_split(text, chr(10)) AS l FROM documents WHERE lang = 'en')) WHERE length(line) <= 120 AND trim(line) <> ''",
                         "line", lang="lang", origin="source", category="lang", type="source", truth="line"),
    "turn": _prose("turn", "conv_id || ':' || turn", "conversations WHERE role = 'user'", "text", category="role"),
    "title": _prose("title", "CAST(page_id AS VARCHAR)",
                    "(SELECT *, replace(replace(replace(replace(regexp_extract(html, '<title>([^<]*)</title>', 1), '&lt;', '<'), '&gt;', '>'), '&quot;', '\"'), '&amp;', '&') AS title FROM pages)",
                    "title", origin="regexp_extract(url, '://([^/?#]*)', 1)", truth="title"),
    "passage": _prose("passage", "CAST(item_id AS VARCHAR)", "benchmark", "text", truth="CAST(item_id AS VARCHAR)"),
    "alert_prep": prepared("alert", ALERT),
    "alert_hard_prep": prepared("alert_hard", ALERT_HARD),
    "request_prep": prepared("request", REQUEST),
    "request_noisy_prep": prepared("request", REQUEST_NOISY),
    "alert_desc": distinct("alert_prep"),
    "alert_hard_desc": distinct("alert_hard_prep"),
    "request_desc": distinct("request_prep"),
    "request_noisy_desc": distinct("request_noisy_prep"),
    "alert_catalog": catalog(ALERT),
    "request_catalog": catalog(REQUEST),
    "recorded_pairs": "SELECT replace(truth, '#', ' ') AS name, split_part(truth, '#', 1) AS action, count(*) AS n_tickets FROM request WHERE truth LIKE '%#%' GROUP BY truth",
    "alert_map": mapping("alert_desc", "alert_catalog"),
    "alert_rest": "SELECT * FROM alert_desc WHERE desc_id NOT IN (SELECT desc_id FROM alert_map)",
    "request_stems": stems(_WORDS | {w for t in REQUEST.synonyms for w in t}),
    "request_desc_stem_words": "SELECT DISTINCT desc_id, coalesce(s.stem, w.word) AS stem FROM (SELECT desc_id, unnest(words) AS word FROM request_desc) w LEFT JOIN request_stems s USING (word)",
    "request_map": mapping_by_stem("request_desc", "request_catalog", "request_stems"),
    "request_rest": "SELECT * FROM request_desc WHERE desc_id NOT IN (SELECT desc_id FROM request_map)",
    "alert_sets": sets("alert_desc"),
    "alert_pairs": pairs("alert_sets"),
    "alert_hard_sets": sets("alert_hard_desc"),
    "alert_hard_pairs": pairs("alert_hard_sets"),
    "rest_sets": sets("alert_rest"),
    "rest_pairs": pairs("rest_sets"),
    # levers on the request vocabulary
    "request_vocab": "SELECT word, count(*) AS freq FROM (SELECT desc_id, unnest(list_distinct(words)) AS word FROM request_desc) GROUP BY word",
    "request_known": f"SELECT unnest([{quoted(sorted(REQUEST.dictionary))}]) AS word",
    "request_synonyms": "SELECT * FROM (VALUES " + ", ".join(f"('{a}', '{b}')" for a, b in REQUEST.synonyms) + ") AS v(word, other)",
    "request_lever1": "SELECT word, freq, coalesce(s.stem, word) AS canonical FROM request_vocab LEFT JOIN request_stems s USING (word)",
    "request_stem_vocab": "SELECT canonical AS word, sum(freq) AS freq FROM request_lever1 GROUP BY canonical",
    "request_stem_known": "SELECT DISTINCT stem AS word FROM request_known JOIN request_stems USING (word)",
    "request_spell": """SELECT word, fixed FROM (SELECT w.word, k.word AS fixed,
 row_number() OVER (PARTITION BY w.word ORDER BY levenshtein(w.word, k.word), coalesce(v.freq, 0) DESC, k.word) AS rn
 FROM (SELECT word FROM request_stem_vocab WHERE word NOT IN (SELECT word FROM request_stem_known) AND length(word) >= 3) w
 JOIN request_stem_known k ON levenshtein(w.word, k.word) <= 2 AND length(k.word) >= 3 LEFT JOIN request_stem_vocab v ON v.word = k.word) WHERE rn = 1""",
    "request_lever2": "SELECT l.word, freq, coalesce(fixed, canonical) AS canonical FROM request_lever1 l LEFT JOIN request_spell s ON s.word = l.canonical",
    "request_vocab2": "SELECT canonical AS word, sum(freq) AS freq FROM request_lever2 GROUP BY canonical",
    "request_syn_stem": "SELECT DISTINCT a.stem AS word, b.stem AS other FROM request_synonyms s JOIN request_stems a ON a.word = s.word JOIN request_stems b ON b.word = s.other",
    # each other name points at one canonical word, so a set is that word and those that point at it
    "request_syn_sets": "SELECT other AS part, word FROM request_syn_stem UNION SELECT other, other FROM request_syn_stem",
    "request_syn_map": """SELECT word, canonical FROM request_syn_sets JOIN (SELECT part, word AS canonical FROM (SELECT part, s.word,
 row_number() OVER (PARTITION BY part ORDER BY coalesce(freq, 0) DESC, s.word) AS rn FROM request_syn_sets s LEFT JOIN request_vocab2 USING (word)) WHERE rn = 1) USING (part)""",
    "request_lever3": "SELECT l.word, freq, coalesce(m.canonical, l.canonical) AS canonical FROM request_lever2 l LEFT JOIN request_syn_map m ON m.word = l.canonical",
    "request_norm_words": """SELECT d.desc_id, any_value(n_tickets) AS n_tickets, list(coalesce(m.canonical, d.word) ORDER BY pos) AS words
 FROM (SELECT desc_id, n_tickets, unnest(words) AS word, generate_subscripts(words, 1) AS pos FROM request_desc) d LEFT JOIN request_lever3 m USING (word) GROUP BY d.desc_id""",
    "request_norm": f"SELECT {ID.format('clean')} AS desc_id, clean, string_split(clean, ' ') AS words, sum(n_tickets) AS n_tickets, count(*) AS n_merged FROM (SELECT array_to_string(words, ' ') AS clean, n_tickets FROM request_norm_words) GROUP BY clean",
    "request_link": f"SELECT desc_id AS old_id, {ID.format('array_to_string(words, chr(32))')} AS desc_id FROM request_norm_words",
}
#: Thresholds as fifths, by the digit that stands for them in names.
THRESHOLDS = {"2": 1, "6": 3, "8": 4}
for _digit, _fifths in THRESHOLDS.items():
    TABLES |= graph("alert_desc", "alert_pairs", _fifths, 5, f"alert_e{_digit}")
    TABLES |= graph("alert_rest", "rest_pairs", _fifths, 5, f"rest_e{_digit}")
    TABLES |= graph("alert_hard_desc", "alert_hard_pairs", _fifths, 5, f"alert_hard_e{_digit}")
# the same levers over the vocabulary of the noisy cartridge
_LEVER = re.compile(r"\brequest_(vocab2?|lever[123]|stem_vocab|spell|syn_map|norm_words|norm|link)\b")
TABLES |= {
    _LEVER.sub(r"noisy_\1", k): re.sub(r"\brequest_desc\b", "request_noisy_desc", _LEVER.sub(r"noisy_\1", v)) for k, v in TABLES.items() if _LEVER.fullmatch(k)
}
# levers of the whole vocabulary applied to what the catalog leaves
TABLES |= {
    f"urest_{k}": re.sub(r"\brequest_desc\b", "request_rest", TABLES[f"request_{k}"].replace("request_norm_words", "urest_norm_words")) for k in ("norm_words", "norm", "link")
}


def first_item(name: str) -> str:
    return f"""SELECT desc_id, name AS issue, 'catalog' AS route, CAST(item_id AS VARCHAR) AS group_key
 FROM (SELECT desc_id, min(item_id) AS item_id FROM {name}_map GROUP BY desc_id) JOIN {name}_catalog USING (item_id)"""


def attached(prep: str, routed: str) -> str:
    return f"""SELECT ticket_id, kind, issue, coalesce(route, 'none') AS route, group_key, truth FROM (SELECT *, CASE WHEN clean <> '' THEN {ID.format("clean")} END AS own_id FROM {prep}) LEFT JOIN {routed} ON desc_id = own_id"""


def by_gram(name: str, link: str) -> str:
    return f"""SELECT l.old_id AS desc_id, label AS issue, 'ngram' AS route, gram AS group_key FROM {link} l JOIN
 (SELECT desc_id, array_to_string(gram, ' ') AS gram FROM {name}_best) USING (desc_id) JOIN {name}_labels USING (gram)"""


def judged_by_majority(issues: str) -> str:
    return f"""SELECT i.*, coalesce(usual = truth, false) AS "right" FROM {issues} i LEFT JOIN (SELECT route, group_key, truth AS usual FROM
 (SELECT route, group_key, truth, row_number() OVER (PARTITION BY route, group_key ORDER BY count(*) DESC, truth) AS rn FROM {issues} WHERE group_key IS NOT NULL GROUP BY route, group_key, truth) WHERE rn = 1) USING (route, group_key)"""


def judged_by_words(issues: str) -> str:
    return f"""SELECT i.*, coalesce(ok, false) AS "right" FROM {issues} i LEFT JOIN (SELECT issue, truth, bool_and(hit) AS ok FROM
 (SELECT p.issue, p.truth, t.part, bool_or(w.part = t.part) AS hit FROM (SELECT DISTINCT issue, truth FROM {issues} WHERE issue IS NOT NULL) p
  JOIN (SELECT truth, coalesce(stem, x) AS part FROM (SELECT truth, unnest(string_split(truth, '#')) AS x FROM (SELECT DISTINCT truth FROM {issues})) LEFT JOIN request_stems ON word = x) t USING (truth)
  JOIN (SELECT issue, coalesce(stem, x) AS part FROM (SELECT issue, unnest(string_split(issue, ' ')) AS x FROM (SELECT DISTINCT issue FROM {issues})) LEFT JOIN request_stems ON word = x) w USING (issue) GROUP BY ALL) GROUP BY ALL) USING (issue, truth)"""


def evaluated(judged: str) -> str:
    return f"""SELECT n, covered, "right", round(CASE WHEN n > 0 THEN covered * 1.0 / n ELSE 0 END, 6) AS coverage, round(CASE WHEN n > 0 THEN "right" * 1.0 / n ELSE 0 END, 6) AS accuracy_all,
 round(CASE WHEN covered > 0 THEN "right" * 1.0 / covered ELSE 0 END, 6) AS accuracy_covered
 FROM (SELECT count(*) AS n, count(issue) AS covered, count(*) FILTER ("right" AND issue IS NOT NULL) AS "right" FROM {judged})"""


def by_clique(graph_name: str) -> str:
    return f"SELECT desc_id, label AS issue, 'cluster' AS route, CAST(group_id AS VARCHAR) AS group_key FROM {graph_name}_groups JOIN {graph_name}_l_label USING (group_id)"


for _feed in ("alert", "alert_hard"):
    for _digit in THRESHOLDS:
        TABLES |= {
            f"{_feed}_c{_digit}_routed": by_clique(f"{_feed}_e{_digit}"),
            f"{_feed}_c{_digit}_issues": attached(f"{_feed}_prep", f"{_feed}_c{_digit}_routed"),
            f"{_feed}_c{_digit}_judged": judged_by_majority(f"{_feed}_c{_digit}_issues"),
        }
TABLES |= {
    "alert_s6_routed": first_item("alert") + " UNION ALL " + by_clique("rest_e6"),
    "alert_s6_issues": attached("alert_prep", "alert_s6_routed"),
    "alert_s6_judged": judged_by_majority("alert_s6_issues"),
}
TABLES |= keyword_parts("req", "request_norm")
TABLES |= keyword_parts("urest", "urest_norm")
TABLES |= keyword_parts("noisy", "noisy_norm")
TABLES |= {
    "alert_routed": first_item("alert") + " UNION ALL " + by_clique("rest_e8"),
    "alert_issues": attached("alert_prep", "alert_routed"),
    "alert_cluster_routed": by_clique("alert_e8"),
    "alert_cluster_issues": attached("alert_prep", "alert_cluster_routed"),
    "alert_judged": judged_by_majority("alert_issues"),
    "request_routed": first_item("request") + " UNION ALL " + by_gram("urest", "urest_link"),
    "request_issues": attached("request_prep", "request_routed"),
    "request_judged": judged_by_words("request_issues"),
    "request_gram_routed": by_gram("req", "request_link"),
    "request_gram_issues": attached("request_prep", "request_gram_routed"),
    "request_gram_judged": judged_by_words("request_gram_issues"),
    "noisy_gram_routed": by_gram("noisy", "noisy_link"),
    "noisy_gram_issues": attached("request_noisy_prep", "noisy_gram_routed"),
    "noisy_gram_judged": judged_by_words("noisy_gram_issues"),
}
# five rounds of label propagation, then blocks of fifty
TABLES["spread_ends"] = "SELECT a, b, dice FROM alert_e6 UNION ALL SELECT b, a, dice FROM alert_e6"
TABLES["spread_0"] = "SELECT desc_id, desc_id AS label FROM alert_desc"
for _round in range(1, 6):
    TABLES[f"spread_{_round}"] = f"""SELECT d.desc_id, least(coalesce(t.label, d.desc_id), d.desc_id) AS label FROM alert_desc d LEFT JOIN
 (SELECT a, label, row_number() OVER (PARTITION BY a ORDER BY w DESC, label) AS rn FROM (SELECT x.a, l.label, round(sum(x.dice), 9) AS w FROM spread_ends x JOIN spread_{_round - 1} l ON l.desc_id = x.b GROUP BY x.a, l.label)) t
 ON t.a = d.desc_id AND t.rn = 1"""
TABLES["spread_groups"] = """SELECT desc_id, min(desc_id) OVER (PARTITION BY label, block) AS group_id FROM
 (SELECT desc_id, label, (row_number() OVER (PARTITION BY label ORDER BY desc_id) - 1) // 50 AS block FROM spread_5)"""
# cliques grown by degree: open holds what may still join the clique, alive what no clique has taken
TABLES["greedy_taken_steps"] = """SELECT 0 AS step, list(v) AS alive, list(v) AS open, CAST([] AS BIGINT[]) AS chosen, CAST(NULL AS BIGINT[]) AS m FROM alert_e6_vertex UNION ALL
 SELECT step + 1, CASE WHEN v IS NULL THEN list_filter(alive, lambda u: NOT list_contains(chosen, u)) ELSE alive END,
  CASE WHEN v IS NULL THEN list_filter(alive, lambda u: NOT list_contains(chosen, u)) ELSE list_filter(open, lambda u: list_contains(near, u)) END,
  CASE WHEN v IS NULL THEN CAST([] AS BIGINT[]) ELSE list_append(chosen, v) END, CASE WHEN v IS NULL THEN chosen END
 FROM (SELECT s.*, x.v, x.near, row_number() OVER (ORDER BY len(list_intersect(x.near, s.open)) DESC NULLS LAST, x.v) AS rn FROM greedy_taken_steps s LEFT JOIN alert_e6_vertex x ON list_contains(s.open, x.v) WHERE len(s.alive) > 0) WHERE rn = 1"""
TABLES["greedy_groups"] = "SELECT unnest(m) AS desc_id, list_min(m) AS group_id FROM greedy_taken_steps WHERE m IS NOT NULL"
# a model of the even tickets, applied to all
TABLES["model_texts"] = """SELECT clean, issue, route FROM (SELECT clean, issue, i.route, row_number() OVER (PARTITION BY clean ORDER BY issue, i.route) AS rn
 FROM alert_prep p JOIN alert_issues i USING (ticket_id) WHERE CAST(ticket_id AS BIGINT) % 2 = 0 AND issue IS NOT NULL AND clean <> '') WHERE rn = 1"""
TABLES["model_near"] = """SELECT clean, issue FROM (SELECT u.clean, m.issue, row_number() OVER (PARTITION BY u.clean ORDER BY round(e.dice, 9) DESC, m.issue) AS rn
 FROM alert_desc u JOIN spread_ends e ON e.a = u.desc_id JOIN alert_desc k ON k.desc_id = e.b JOIN model_texts m ON m.clean = k.clean WHERE u.clean NOT IN (SELECT clean FROM model_texts)) WHERE rn = 1"""
TABLES |= keyword_parts("reqraw", "request_desc")
TABLES |= prose("first_line", 10) | prose("short_line", 10) | prose("turn", 10)

def lever_variant(name: str, levers: tuple[str, ...]) -> dict[str, str]:
    """Requests normalised with some of the levers, their n-grams and issues."""
    steps = ("lever1", "stem_vocab", "stem_known", "spell", "lever2", "vocab2", "syn_stem", "syn_sets", "syn_map", "lever3", "norm_words", "norm", "link")
    own = re.compile(rf"\brequest_({'|'.join(steps)})\b")
    out = {f"{name}_{k}": own.sub(rf"{name}_\1", TABLES[f"request_{k}"]) for k in steps}
    if "stem" not in levers:
        out[f"{name}_lever1"] = "SELECT word, freq, word AS canonical FROM request_vocab"
        out[f"{name}_stem_known"] = "SELECT word FROM request_known"
        out[f"{name}_syn_stem"] = "SELECT DISTINCT word, other FROM request_synonyms"
    if "spell" not in levers:
        out[f"{name}_lever2"] = f"SELECT word, freq, canonical FROM {name}_lever1"
    if "synonym" not in levers:
        out[f"{name}_lever3"] = f"SELECT word, freq, canonical FROM {name}_lever2"
    return out | keyword_parts(name, f"{name}_norm") | {
        f"{name}_gram_routed": by_gram(name, f"{name}_link"),
        f"{name}_gram_issues": attached("request_prep", f"{name}_gram_routed"),
        f"{name}_gram_judged": judged_by_words(f"{name}_gram_issues"),
    }


def list_variant(name: str, cartridge: Cartridge) -> dict[str, str]:
    """Alerts cleaned with other lists, their cliques at 0.8 and issues."""
    return {
        f"{name}_prep": prepared("alert", cartridge),
        f"{name}_desc": distinct(f"{name}_prep"),
        f"{name}_sets": sets(f"{name}_desc"),
        f"{name}_pairs": pairs(f"{name}_sets"),
    } | graph(f"{name}_desc", f"{name}_pairs", 4, 5, f"{name}_e8") | {
        f"{name}_routed": by_clique(f"{name}_e8"),
        f"{name}_issues": attached(f"{name}_prep", f"{name}_routed"),
        f"{name}_judged": judged_by_majority(f"{name}_issues"),
    }


_RECURSIVE = re.compile(r"\b\w+_(?:reach|family_steps|taken_steps)\b")


def sql(query: str) -> str:
    """query with the WITH clause it needs."""
    order: list[str] = []

    def need(text: str, own: str = "") -> None:
        for name in dict.fromkeys(re.findall(r"\b\w+\b", text)):
            if name in TABLES and name not in order and name != own:
                need(TABLES[name], name)
                if name not in order:
                    order.append(name)

    need(query)
    if not order:
        return query
    recursive = " RECURSIVE" if any(_RECURSIVE.fullmatch(n) for n in order) else ""
    how = lambda n: "" if _RECURSIVE.fullmatch(n) else "MATERIALIZED "
    return f"WITH{recursive} " + ",\n".join(f"{n} AS {how(n)}({TABLES[n]})" for n in order) + "\n" + query
