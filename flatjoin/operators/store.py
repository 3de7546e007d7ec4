"""The three-way triple store: each triple placed by subject, property and object.

Copies are bucketed tables with equal bucket counts, cut to files by property; ``type`` in the
property copy is cut again by class. Two patterns that share a variable in any position read
copies bucketed on it, so their join moves nothing. Rare properties share one partition.
"""

from __future__ import annotations

import uuid
from contextlib import contextmanager
from collections.abc import Callable, Iterable
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from flatjoin.model.query import TriplePattern, Var
from flatjoin.sources.storage import written

TAIL = "tail"


@dataclass(frozen=True)
class TripleStore:
    spark: SparkSession
    prefix: str
    buckets: int
    heavy: frozenset[str]
    leaves: dict = field(default_factory=dict, compare=False, repr=False)

    def table(self, placement: str) -> DataFrame:
        return self.spark.table(f"{self.prefix}_by_{placement}")

    def files_for(self, pattern: TriplePattern, placement: str) -> str | None:
        """Partition filter of a pattern; None reads all files."""
        if isinstance(pattern.p, Var):
            return None
        bucket = pattern.p.value if pattern.p.value in self.heavy else TAIL
        out = f"prop_bucket = '{bucket}'"
        if placement == "p" and pattern.p.value == "type" and not isinstance(pattern.o, Var):
            out += f" and type_obj_bucket = '{pattern.o.value}'"
        return out

    def leaf(self, pattern: TriplePattern, placement: str) -> DataFrame:
        """Bindings of a pattern, read from one copy; made once for each pattern and copy."""
        key = (pattern, placement or "s")
        if key not in self.leaves:
            files = self.files_for(pattern, key[1])
            self.leaves[key] = bind(self.table(key[1]), pattern, only=files)
        return self.leaves[key]

    def drop(self) -> None:
        for k in "spo":
            self.spark.sql(f"DROP TABLE IF EXISTS {self.prefix}_by_{k}")


def bind(df: DataFrame, pattern: TriplePattern, more: tuple[Column, ...] = (), only: str | None = None) -> DataFrame:
    """Constants as filters, variables as columns; a repeated variable as an equality.

    ``df`` has s and o, and p where a property is to be checked; ``only`` is a condition on files.
    """
    first: dict[str, str] = {}
    have = set(df.columns)
    test = F.expr(only) if only else F.lit(True)
    for k in "spo":
        t = getattr(pattern, k)
        if k not in have:
            continue
        if not isinstance(t, Var):
            test = test & (F.col(k) == t.value)
        elif t.name in first:
            test = test & (F.col(k) == F.col(first[t.name]))
        else:
            first[t.name] = k
    return df.where(test).select(*(F.col(k).alias(v) for v, k in sorted(first.items())), *more)


def write_triple_store(triples: DataFrame, prefix: str | None = None, buckets: int = 8, heavy_share: float = 0.001, type_split: bool = True) -> TripleStore:
    """Write the three copies, one shuffle each; properties above ``heavy_share`` get own files."""
    spark = triples.sparkSession
    triples = written(triples.select("s", "p", "o"), "triples")  # made once for the count and the copies
    prefix = prefix or f"triples_{uuid.uuid4().hex}"
    counts = {r["p"]: r["count"] for r in triples.groupBy("p").count().collect()}  # a row for each property
    total = sum(counts.values())
    heavy = frozenset(p for p, n in counts.items() if n >= heavy_share * total)
    bucket = F.when(F.col("p").isin(*heavy), F.col("p")).otherwise(F.lit(TAIL)) if heavy else F.lit(TAIL)
    base = triples.select("s", "p", "o", bucket.alias("prop_bucket"))
    for key in "spo":
        df, parts = base, ["prop_bucket"]
        if key == "p":
            own = F.when(F.col("p") == "type", F.col("o")).otherwise(F.lit("-")) if type_split else F.lit("-")
            df, parts = df.withColumn("type_obj_bucket", own), ["prop_bucket", "type_obj_bucket"]
        # One task holds a bucket of all properties: files are buckets times properties, not tasks times that.
        df.repartition(buckets, key).write.partitionBy(*parts).bucketBy(buckets, key).sortBy(key).mode("overwrite").saveAsTable(f"{prefix}_by_{key}")
    return TripleStore(spark, prefix, buckets, heavy)


@contextmanager
def open_writers(spark: SparkSession, n: int):
    """Within: a task keeps a file open for each part or bucket, and does not sort its rows by that first."""
    key = "spark.sql.maxConcurrentOutputFileWriters"
    before = spark.conf.get(key)
    spark.conf.set(key, str(n))
    try:
        yield
    finally:
        spark.conf.set(key, before)


class PropertyStore:
    """The three-way store loaded by property: a copy is written when a pattern first reads it.

    ``make`` gives a property's (s, o) rows; those of the properties in ``sets`` do not repeat. A query
    waits for its own properties, in the copies that its plans place patterns in, and for no others.
    """

    def __init__(self, spark: SparkSession, make: Callable[[str], DataFrame], properties: Iterable[str], buckets: int = 8, sets: Iterable[str] = ()):
        self.sets = frozenset(sets)
        self.spark, self.make, self.properties, self.buckets = spark, make, tuple(properties), buckets
        self.prefix = f"triples_{uuid.uuid4().hex}"
        self._written: dict[tuple[str, str], str] = {}
        self._leaves: dict[tuple[TriplePattern, str], DataFrame] = {}
        self._single: dict[str, bool] = {}

    def name(self, p: str, placement: str = "s") -> str:
        """Table of a property's copy; later copies are made from the first one."""
        if (p, placement) not in self._written:
            first = next((t for (q, _), t in self._written.items() if q == p), None)
            df = self.spark.table(first).select("s", "o") if first else self.make(p).select("s", "o")
            distinct = not first and p not in self.sets
            if placement == "p":  # one value: its rows meet in one task, distinct before
                df = (df.distinct() if distinct else df).withColumn("p", F.lit(p)).repartition(self.buckets, "p")
            else:
                df = df.repartition(self.buckets, placement)  # equal rows meet, and are made distinct where they are
                # Rows of a term follow each other; an order of strings would compare them row by row.
                df = (df.distinct() if distinct else df).sortWithinPartitions(F.xxhash64(placement)).withColumn("p", F.lit(p))
            split = ["type_obj_bucket"] if p == "type" and placement == "p" else []
            if split:
                df = df.withColumn("type_obj_bucket", F.col("o"))
            name = f"{self.prefix}_{p.lower()}_by_{placement}"
            with open_writers(self.spark, self.buckets):
                df.select("s", "p", "o", *split).write.partitionBy(*split).bucketBy(self.buckets, placement).saveAsTable(name)
            self._written[p, placement] = name
        return self._written[p, placement]

    def triples(self, properties: Iterable[str] | None = None) -> DataFrame:
        """(s, p, o) of the properties; of all without a choice."""
        out = None
        for p in properties if properties is not None else self.properties:
            own = self.spark.table(self.name(p)).select("s", "p", "o")
            out = own if out is None else out.unionByName(own)
        return out

    def leaf(self, pattern: TriplePattern, placement: str) -> DataFrame:
        """Bindings of a pattern, read from one copy; made once for each pattern and copy."""
        key = (pattern, placement or "s")
        if key not in self._leaves:
            if isinstance(pattern.p, Var):
                df, files = self.triples(), None
            elif pattern.p.value not in self.properties:
                df, files = self.triples(self.properties[:1]), None  # the pattern's test on p keeps none
            else:
                df = self.spark.table(self.name(pattern.p.value, key[1]))
                files = f"type_obj_bucket = '{pattern.o.value}'" if "type_obj_bucket" in df.columns and not isinstance(pattern.o, Var) else None
            self._leaves[key] = bind(df, pattern, only=files)
        return self._leaves[key]

    def single_valued(self, p: str) -> bool:
        """Whether every subject has one object only, by an exact count over the subject copy."""
        if p not in self._single:
            most = self.spark.table(self.name(p)).groupBy("s").count().agg(F.max("count")).first()[0]
            self._single[p] = (most or 0) <= 1
        return self._single[p]

    def drop(self) -> None:
        for name in self._written.values():
            self.spark.sql(f"DROP TABLE IF EXISTS {name}")
        self._written.clear()
        self._leaves.clear()


def encode_terms(triples: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(terms(id, term), triples with ids): a dictionary without collisions.

    Ids come from the position in a range partition of the sorted distinct terms.
    """
    terms = triples.select(F.explode(F.array("s", "p", "o")).alias("term")).distinct()
    # An id holds its partition and place; written once, so every later read agrees.
    terms = written(terms.repartitionByRange("term").sortWithinPartitions("term").select(F.monotonically_increasing_id().alias("id"), "term"), "terms")
    out = triples.select("s", "p", "o")
    for k in "spo":
        out = out.join(terms.select(F.col("id").alias(f"{k}_id"), F.col("term").alias(k)), k)
    return terms, out.select(F.col("s_id").alias("s"), F.col("p_id").alias("p"), F.col("o_id").alias("o"))
