"""The miner as a model: fit, transform, explain, save, load; and rule versions in force at a time."""

from __future__ import annotations

import json
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..sources.tables import save
from . import classify, mining, terms


@dataclass
class RuleModel:
    """Rules with the dictionary that tuples are tokenised by."""

    attributes: list[str]
    classes: list[str]
    default: int
    dictionary: DataFrame
    found: DataFrame  # confident rules
    weak: DataFrame
    missing: str = "skip"
    logged: list[dict] = field(default_factory=list)

    def tokenise(self, df: DataFrame) -> DataFrame:
        """Tuples with tokens; a relation without a class gets a null one."""
        known = df if "cls" in df.columns else df.withColumn("cls", F.lit(None).cast("string"))
        place = F.array_position(F.array(*[F.lit(c) for c in self.classes]), F.col("cls")) - 1
        return terms.tokenise(known.withColumn("cls", place.cast("int")), self.dictionary, self.attributes, missing=self.missing)

    def name(self, c: str):
        return F.element_at(F.array(*[F.lit(x) for x in self.classes]), F.col(c) + 1)

    def transform(self, df: DataFrame, fallback: bool = False, policy: str = "confidence") -> DataFrame:
        """``tuple_id, pred, conf, origin`` of every tuple."""
        scored = classify.score(self.tokenise(df), self.found, self.default, self.weak if fallback else None, policy, len(self.classes))
        return scored.select("tuple_id", self.name("pred").alias("pred"), "conf", "origin")

    def rules(self) -> DataFrame:
        named = terms.with_text(self.found, self.dictionary)
        return named.select("pattern_text", "len", *terms.class_columns(len(self.classes)), "supp", "conf", self.name("label").alias("label"))

    def log(self) -> list[dict]:
        return self.logged

    def explain(self, df: DataFrame, tuple_id) -> DataFrame:
        """All rules that cover one tuple, the one that decides first."""
        one = self.tokenise(df.filter(F.col("tuple_id") == tuple_id))
        met = classify.matches(one.select("tuple_id", "tokens"), self.found.select("pattern", "conf", "supp", "label"))
        met = met.withColumn("place", F.row_number().over(Window.partitionBy("tuple_id").orderBy(classify.rank().desc())))
        return terms.with_text(met, self.dictionary).select("place", "pattern_text", self.name("label").alias("label"), "conf", "supp").orderBy("place")

    def save(self, path: str) -> None:
        for part in ("dictionary", "found", "weak"):
            save(getattr(self, part), f"{path}/{part}")
        facts = {k: getattr(self, k) for k in ("attributes", "classes", "default", "missing", "logged")}
        save(self.dictionary.sparkSession.createDataFrame([(json.dumps(facts),)], "facts string"), f"{path}/facts")

    @staticmethod
    def load(spark: SparkSession, path: str) -> RuleModel:
        facts = json.loads(spark.read.parquet(f"{path}/facts").first()["facts"])
        tables = {part: spark.read.parquet(f"{path}/{part}") for part in ("dictionary", "found", "weak")}
        return RuleModel(**facts, **tables)


def fit(df: DataFrame, attributes: list[str], classes: list[str] | None = None, missing: str = "skip", **options) -> RuleModel:
    """Mine ``df`` (tuple_id, attributes, cls); ``options`` are those of ``mining.Options``."""
    classes = classes or sorted(r["cls"] for r in df.filter("cls is not null").select("cls").distinct().collect())  # few
    r = mining.mine(df, attributes, classes, mining.Options(**options), missing)
    return RuleModel(list(attributes), list(classes), classify.default_class(terms.ordinals(df, classes)), r.dictionary, r.rules, r.weak, missing, r.log)


def in_force(events: DataFrame, versions: DataFrame, at: str, since: str) -> DataFrame:
    """Each event with the last version that began at or before its time; null before the first one.

    Versions are few (one row per run), so they travel as one array beside the rows: no join of ranges,
    no sort of events.
    """
    table = versions.agg(F.array_sort(F.collect_list(F.struct(F.col(since).alias("since"), "version"))).alias("versions"))
    past = F.filter("versions", lambda v: v["since"] <= F.col(at))
    last = F.when(F.size(past) > 0, F.element_at(past, -1)["version"])
    return events.crossJoin(F.broadcast(table)).withColumn("version", last).drop("versions")
