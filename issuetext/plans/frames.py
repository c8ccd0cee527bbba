"""The intermediate results that queries share, by name, over one folder of tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from issuetext.operators import catalog, graph, keywords, ngrams, normalize, prepare, similarity
from issuetext.plans import pipeline
from issuetext.plans.cartridges import CARTRIDGES, REQUEST, Cartridge, catalog_frame
from issuetext.plans.storage import written
from issuetext.sources import feeds

#: A prose word is in the dictionary from so many reports on.
PROSE_LEAST = 10


class Frames:
    """Lazy DataFrames; what several plans reread is written once to the shared folder."""

    def __init__(self, spark: SparkSession, sf_dir: str):
        self.spark, self.sf_dir = spark, sf_dir
        self._made: dict[tuple, DataFrame] = {}

    def _once(self, *key, make) -> DataFrame:
        if key not in self._made:
            self._made[key] = make()
        return self._made[key]

    def table(self, name: str) -> DataFrame:
        return feeds.table(self.spark, self.sf_dir, name)

    def feed(self, name: str) -> DataFrame:
        return feeds.FEEDS[name.removesuffix("_noisy")](self.spark, self.sf_dir)

    def prep(self, name: str) -> DataFrame:
        """Prepared tickets of a feed; prose goes through a dictionary table."""
        if name in CARTRIDGES:
            return prepare.clean_descriptions(self.feed(name), CARTRIDGES[name])
        return self._once("prep", name, make=lambda: written(prepare.clean_by_dictionary(self.feed(name), self.dictionary(name)), f"{name}-prep"))

    def dictionary(self, name: str) -> DataFrame:
        return self._once("dictionary", name, make=lambda: written(prepare.dictionary_from(self.feed(name), PROSE_LEAST), f"{name}-dictionary"))

    def kept(self, name: str) -> DataFrame:
        """What prepared tickets are read for again and again, cleaned once."""
        return self._once("kept", name, make=lambda: written(self.prep(name).select(*pipeline.KEPT), f"{name}-kept"))

    def counted(self, name: str) -> DataFrame:
        """Equal prepared tickets as one row with their number."""
        return self._once("counted", name, make=lambda: written(pipeline.counted(self.kept(name)), f"{name}-counted"))

    def desc(self, name: str) -> DataFrame:
        def make() -> DataFrame:
            source = self._made.get(("counted", name))
            if source is None:
                source = self._made.get(("kept", name), self.prep(name))
                found = prepare.distinct_descriptions(source)
            else:
                found = prepare.distinct_descriptions(source, "tickets")
            out = written(found, f"{name}-desc")
            prepare.check_ids(out)
            return out

        return self._once("desc", name, make=make)

    def catalog(self, name: str) -> DataFrame:
        return catalog_frame(self.spark, CARTRIDGES[name].catalog)

    def mapping(self, name: str) -> DataFrame:
        """Catalog mapping; requests match on stems."""
        stems = self.stems() if name.startswith("request") else None
        return self._once("map", name, make=lambda: written(catalog.map_to_catalog(self.desc(name), self.catalog(name), stems), f"{name}-map"))

    def stems(self) -> DataFrame:
        words = sorted(REQUEST.dictionary | REQUEST.include | {w for pair in REQUEST.synonyms for w in pair})
        vocab = self.spark.createDataFrame([(w,) for w in words], "word string")
        return self._once("stems", make=lambda: written(normalize.stem_map(vocab), "stems"))

    def rest(self, name: str) -> DataFrame:
        return self._once("rest", name, make=lambda: written(catalog.unmapped(self.desc(name), self.mapping(name)), f"{name}-rest"))

    def edges(self, name: str, threshold: float, rest: bool = False) -> DataFrame:
        source = self.rest if rest else self.desc
        return self._once("edges", name, threshold, rest, make=lambda: written(similarity.dice_join(source(name), threshold), f"{name}-edges"))

    def cliques(self, name: str, threshold: float, rest: bool = False) -> DataFrame:
        source = self.rest if rest else self.desc
        return self._once("cliques", name, threshold, rest, make=lambda: written(graph.clique_groups(source(name), self.edges(name, threshold, rest)), f"{name}-groups"))

    def words(self, cartridge: Cartridge, which: str) -> DataFrame:
        rows = {
            "known": [(w,) for w in sorted(cartridge.dictionary)],
            "synonyms": list(cartridge.synonyms),
        }[which]
        return self.spark.createDataFrame(rows, "word string" if which == "known" else "word string, other string")

    @property
    def levers(self) -> DataFrame:
        return self.lever_map("request")

    def lever_map(self, name: str) -> DataFrame:
        """Composed word map over the vocabulary of a request feed."""
        make = lambda: normalize.composed_map(normalize.vocabulary(self.desc(name)), self.words(REQUEST, "known"), self.words(REQUEST, "synonyms"))
        return self._once("levers", name, make=lambda: written(make(), f"{name}-levers"))

    def norm(self, name: str = "request") -> DataFrame:
        """Distinct descriptions after all levers."""
        return self._once("norm", name, make=lambda: written(normalize.merge_distinct(self.normalized(name)), f"{name}-norm"))

    def normalized(self, name: str = "request") -> DataFrame:
        return self._once("normalized", name, make=lambda: written(normalize.normalize(self.desc(name), self.lever_map(name)), f"{name}-normalized"))

    def working(self, name: str) -> DataFrame:
        """What keywords are taken from: normalised requests, other feeds as cleaned."""
        normal = {"req": "request", "noisy": "request_noisy"}
        return self.norm(normal[name]) if name in normal else self.desc("request" if name == "reqraw" else name)

    def system_issues(self, threshold: float = 0.8) -> DataFrame:
        """Tickets of the alert feed through catalog and cliques."""
        make = lambda: pipeline.Engine(self.spark, CARTRIDGES["alert"]).system(self.feed("alert"), threshold)
        return self._once("system", threshold, make=lambda: written(make(), "system-issues"))

    def user_issues(self) -> DataFrame:
        """Tickets of the request feed through catalog, levers and n-grams."""
        return self._once("user", make=lambda: written(pipeline.Engine(self.spark, REQUEST).user(self.feed("request")), "user-issues"))

    def gram_issues(self, name: str = "req", max_n: int = 4, feed: str = "request") -> DataFrame:
        """Tickets of a request feed through levers and n-grams alone."""

        make = lambda: pipeline.attach(self.kept(feed), self.gram_routes(name, max_n, feed))
        return self._once("gram-issues", name, max_n, feed, make=lambda: written(make(), "gram-issues"))

    def gram_routes(self, name: str, max_n: int, feed: str) -> DataFrame:
        """Issues of a feed's descriptions from n-grams over their normalised forms."""
        self.kept(feed)
        issues = pipeline.ngram_issues(self.working(name), self.grams(name, max_n))
        texts = self.normalized(feed) if name in ("req", "noisy") else self.desc(feed)
        back = texts.select(F.col("desc_id").alias("old"), prepare.text_id(F.col("clean")).alias("desc_id")).join(issues, "desc_id")
        return back.select(F.col("old").alias("desc_id"), "issue", "route", "group_key")

    def gram_counts(self, name: str = "req", max_n: int = 4, feed: str = "request") -> DataFrame:
        """The same issues over equal tickets as one row (tickets: how many), for measures."""
        tickets = self.counted(feed)
        return pipeline.attached(tickets, written(self.gram_routes(name, max_n, feed), "gram-routes"), ("kind", "tickets"))

    def ranks(self, name: str) -> DataFrame:
        return self._once("ranks", name, make=lambda: written(keywords.keyword_ranks(keywords.content_words(keywords.word_frequency(self.working(name)))), f"{name}-ranks"))

    def tags(self, name: str, k: int = 15) -> DataFrame:
        return keywords.tag_keywords(self.working(name), self.ranks(name).where(f"rank <= {k}"))

    def grams(self, name: str, max_n: int = 4, min_support: int = 3) -> DataFrame:
        """N-grams of up to max_n words; all lengths come from one growth to four words or more."""
        levels = self._once("levels", name, max(4, max_n), min_support, make=lambda: ngrams.ngram_levels(self.working(name), self.tags(name), max(4, max_n), min_support))
        return self._once("grams", name, max_n, min_support, make=lambda: written(levels[max_n], f"{name}-grams"))
