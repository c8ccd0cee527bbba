"""The whole method: tickets in, one issue a ticket out."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from issuetext.operators import catalog, graph, keywords, labels, ngrams, normalize, prepare, similarity
from issuetext.plans.cartridges import Cartridge, catalog_frame
from issuetext.plans.storage import written

#: Columns that a route hands over: by description.
ROUTED = ("desc_id", "issue", "route", "group_key")


def catalog_issues(desc: DataFrame, mapping: DataFrame, items: DataFrame) -> DataFrame:
    """ROUTED of descriptions that the catalog has; the item with the least id names the issue."""
    first = catalog.resolve(mapping, desc, items, "first").join(items.select("item_id", "name"), "item_id")
    return first.select("desc_id", F.col("name").alias("issue"), F.lit("catalog").alias("route"), F.col("item_id").cast("string").alias("group_key"))


def clique_issues(desc: DataFrame, groups: DataFrame) -> DataFrame:
    """ROUTED of clique groups with their labels."""
    named = groups.join(labels.group_labels(groups, desc), "group_id")
    return named.select("desc_id", F.col("label").alias("issue"), F.lit("cluster").alias("route"), F.col("group_id").cast("string").alias("group_key"))


def ngram_issues(desc: DataFrame, grams: DataFrame) -> DataFrame:
    """ROUTED of descriptions that hold a keyword: their best n-gram, in readable order."""
    best = ngrams.assign_best(grams).withColumn("gram", F.array_join("gram", " "))
    named = best.join(ngrams.gram_labels(grams, desc), "gram")
    return named.select("desc_id", F.col("label").alias("issue"), F.lit("ngram").alias("route"), F.col("gram").alias("group_key"))


#: Columns of prepared tickets that issues are attached to.
KEPT = ("ticket_id", "kind", "truth", "clean")


def attach(prepared: DataFrame, routed: DataFrame) -> DataFrame:
    """(ticket_id, kind, issue, route, group_key, truth): issues of descriptions brought back to all tickets."""
    return attached(prepared, routed, ("ticket_id", "kind")).select("ticket_id", "kind", "issue", "route", "group_key", "truth")


def attached(prepared: DataFrame, routed: DataFrame, carried: tuple[str, ...]) -> DataFrame:
    """carried + truth, issue, route, group_key of rows that have a cleaned description."""
    keyed = prepared.select(*carried, "truth", F.when(F.col("clean") != "", prepare.text_id(F.col("clean"))).alias("desc_id"))
    return keyed.join(routed, "desc_id", "left").withColumn("route", F.coalesce("route", F.lit("none"))).drop("desc_id")


def counted(prepared: DataFrame) -> DataFrame:
    """(kind, truth, clean, tickets): equal tickets as one row, for measures over many variants."""
    return prepared.groupBy("kind", "truth", "clean").agg(F.count(F.lit(1)).alias("tickets"))


@dataclass
class Engine:
    """Runs either path, or both by the kind of a ticket; then other (default: the same) serves user tickets."""

    spark: SparkSession
    cartridge: Cartridge
    other: Cartridge | None = None

    def prepare(self, tickets: DataFrame) -> DataFrame:
        return prepare.clean_descriptions(tickets, self.cartridge)

    def catalog(self) -> DataFrame:
        return catalog_frame(self.spark, self.cartridge.catalog)

    def _start(self, tickets: DataFrame, stems: bool) -> tuple[DataFrame, DataFrame, DataFrame, DataFrame]:
        ready = written(self.prepare(tickets).select(*KEPT), "prepared")
        desc = written(prepare.distinct_descriptions(ready), "desc")
        prepare.check_ids(desc)
        stem = normalize.stem_map(normalize.vocabulary(desc).select("word").unionByName(catalog.catalog_terms(self.catalog()).select("word"))) if stems else None
        mapping = written(catalog.map_to_catalog(desc, self.catalog(), stem), "mapping")
        return ready, desc, mapping, written(catalog.unmapped(desc, mapping), "rest")

    def system(self, tickets: DataFrame, threshold: float = 0.6) -> DataFrame:
        """Catalog, then cliques of the threshold graph."""
        ready, desc, mapping, rest = self._start(tickets, stems=False)
        edges = written(similarity.dice_join(rest, threshold), "edges")
        groups = written(graph.clique_groups(rest, edges), "groups")
        return attach(ready, catalog_issues(desc, mapping, self.catalog()).unionByName(clique_issues(rest, groups)))

    def user(self, tickets: DataFrame, k: int = 15, max_n: int = 4, min_support: int = 3, levers: tuple[str, ...] = normalize.LEVERS) -> DataFrame:
        """Catalog on stems, then levers, keywords and n-grams."""
        ready, desc, mapping, rest = self._start(tickets, stems=True)
        if levers:
            known = self.spark.createDataFrame([(w,) for w in sorted(self.cartridge.dictionary)], "word string")
            pairs = self.spark.createDataFrame(list(self.cartridge.synonyms), "word string, other string")
            words = written(normalize.composed_map(normalize.vocabulary(desc), known, pairs, levers), "levers")
            changed = written(normalize.normalize(rest, words), "normalized")
        else:
            changed = rest
        merged = written(normalize.merge_distinct(changed), "merged")
        ranks = keywords.keyword_ranks(keywords.content_words(keywords.word_frequency(merged)), k)
        grams = written(ngrams.build_ngrams(merged, keywords.tag_keywords(merged, ranks), max_n, min_support), "grams")
        issues = ngram_issues(merged, grams)
        back = changed.select(F.col("desc_id").alias("old"), prepare.text_id(F.col("clean")).alias("desc_id")).join(issues, "desc_id")
        back = back.select(F.col("old").alias("desc_id"), "issue", "route", "group_key")
        return attach(ready, catalog_issues(desc, mapping, self.catalog()).unionByName(back))

    def run(self, tickets: DataFrame, threshold: float = 0.6, k: int = 15, max_n: int = 4) -> DataFrame:
        """System tickets by cliques, all others by n-grams."""
        system = self.system(tickets.where("kind = 'system'"), threshold)
        people = Engine(self.spark, self.other or self.cartridge)
        return system.unionByName(people.user(tickets.where("kind is null or kind <> 'system'"), k, max_n))


@dataclass
class IssueModel:
    """A frozen result: cleaned text to issue, for tickets that come later."""

    table: DataFrame

    @staticmethod
    def fit(prepared: DataFrame, issues: DataFrame) -> IssueModel:
        """From prepared tickets and their issues (ticket_id, issue, route)."""
        both = prepared.select("ticket_id", "clean").join(issues.where("issue is not null").select("ticket_id", "issue", "route"), "ticket_id")
        return IssueModel(both.where("clean <> ''").groupBy("clean").agg(F.min(F.struct("issue", "route")).alias("i")).select("clean", "i.issue", "i.route"))

    def save(self, path: str) -> None:
        self.table.write.mode("overwrite").parquet(path)

    @staticmethod
    def load(spark: SparkSession, path: str) -> IssueModel:
        return IssueModel(spark.read.parquet(path))

    def apply(self, prepared: DataFrame, threshold: float | None = None) -> DataFrame:
        """(ticket_id, issue, route): exact texts; with a threshold, unseen ones take the nearest text's issue by Dice."""
        known = self.table.select("clean", "issue", "route")
        exact = prepared.select("ticket_id", "clean").join(known, "clean", "left")
        if threshold is None:
            return exact.select("ticket_id", "issue", F.coalesce("route", F.lit("none")).alias("route"))
        unseen = exact.where("issue is null and clean <> ''").select("clean").distinct()
        as_desc = lambda df: df.select(prepare.text_id(F.col("clean")).alias("desc_id"), F.split("clean", " ").alias("words"), "clean")
        all_texts = written(as_desc(unseen).unionByName(as_desc(known)), "texts")
        pairs = similarity.dice_join(all_texts, threshold)
        both = pairs.select("a", "b", "dice").unionByName(pairs.select(F.col("b").alias("a"), F.col("a").alias("b"), "dice"))
        by_id = known.select(prepare.text_id(F.col("clean")).alias("b"), F.col("issue").alias("near_issue"))
        best = both.join(by_id, "b").withColumn("rn", F.row_number().over(W.partitionBy("a").orderBy(F.desc(F.round("dice", 9)), "near_issue"))).where("rn = 1")
        near = as_desc(unseen).join(best, F.col("desc_id") == F.col("a")).select(F.col("clean").alias("n_clean"), "near_issue")
        out = exact.join(near, F.col("clean") == F.col("n_clean"), "left")
        route = F.when(F.col("issue").isNotNull(), F.col("route")).when(F.col("near_issue").isNotNull(), "nearest").otherwise("none")
        return out.select("ticket_id", F.coalesce("issue", "near_issue").alias("issue"), route.alias("route"))
