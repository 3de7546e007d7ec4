"""A triple view over the given tables, by property.

Subjects and objects are class letters with keys, or literals. A null column yields no
triple; every property is a set.
"""

from __future__ import annotations

from contextlib import contextmanager

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from flatjoin.model.query import BgpQuery, TriplePattern, Var
from flatjoin.operators.store import bind
from flatjoin.plans.physical import Estimates, PatternStats
from flatjoin.sources.storage import read_table, written

CORE = ("type", "name", "inRegion", "operatesIn", "basedIn", "contact", "supplies", "bought", "servedBy", "shippedFrom")
EXTRA = (
    "orderedBy", "status", "priority", "orderDay", "ofOrder", "ofPart", "fromSupplier", "flag", "kind", "byUser", "lang", "source", "quality", "toxic",
    "next", "inConv", "role", "onHost", "linksTo", "label", "itemText",
)
EVERY = CORE + EXTRA
#: Properties whose objects are literals.
LITERAL = frozenset({"name", "contact", "status", "priority", "orderDay", "flag", "linksTo", "kind", "byUser", "lang", "source", "quality", "toxic", "role", "onHost", "label", "itemText"})


#: Properties whose rows are made distinct by their keys: their terms need no second distinct.
DISTINCT = frozenset({"supplies", "bought", "servedBy", "shippedFrom"})


def _iri(letter: str, *keys: str) -> Column:
    return F.concat(F.lit(letter), F.concat_ws("_", *(F.col(k).cast("string") for k in keys)))


#: A line has no key but all its columns; doubles go in as hundredths, times as microseconds.
LINE_COLUMNS = ("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_returnflag", "l_linestatus")
LINE_DECIMALS = ("l_quantity", "l_extendedprice", "l_discount", "l_tax")


def _line() -> Column:
    plain = [F.col(c).cast("string") for c in LINE_COLUMNS]
    cents = [F.round(F.col(c) * 100).cast("bigint").cast("string") for c in LINE_DECIMALS]
    day = F.unix_micros(F.col("l_shipdate").cast("timestamp")).cast("string")
    return F.concat(F.lit("L"), F.md5(F.concat_ws("|", *plain, *cents, day)))


class TripleView:
    """Properties of one scale's tables as (s, o) DataFrames."""

    def __init__(self, spark: SparkSession, sf_dir: str):
        self.spark, self.sf_dir = spark, sf_dir

    def table(self, name: str) -> DataFrame:
        return read_table(self.spark, self.sf_dir, name)

    def _pairs(self, df: DataFrame, s: Column, o: Column, distinct: bool = False) -> DataFrame:
        out = df.select(s.alias("s"), o.alias("o")).withColumn("o", F.col("o").cast("string")).where("s is not null and o is not null")
        return out.distinct() if distinct else out

    def _sales(self) -> DataFrame:
        orders = self.table("orders").select("o_orderkey", "o_custkey")
        lines = self.table("lineitem").select("l_orderkey", "l_partkey", "l_suppkey")
        return lines.join(orders, lines["l_orderkey"] == orders["o_orderkey"])

    def types(self, of: str | None = None) -> DataFrame:
        """Class membership; with a class only the tables and rows that can hold it."""
        t = self.table
        balance = F.when(F.col("s_acctbal") < 0, "LowBal").when(F.col("s_acctbal") < 5000, "MidBal").otherwise("HighBal")
        parts = [
            ("Region", lambda: self._pairs(t("region"), _iri("R", "r_regionkey"), F.lit("Region"))),
            ("Nation", lambda: self._pairs(t("nation"), _iri("N", "n_nationkey"), F.lit("Nation"))),
            ("Customer", lambda: self._pairs(t("customer"), _iri("C", "c_custkey"), F.lit("Customer"))),
            ("Seg_", lambda: self._pairs(t("customer"), _iri("C", "c_custkey"), F.concat(F.lit("Seg_"), F.col("c_mktsegment")))),
            ("Supplier", lambda: self._pairs(t("supplier"), _iri("S", "s_suppkey"), F.lit("Supplier"))),
            ("Bal", lambda: self._pairs(t("supplier").where("s_acctbal is not null"), _iri("S", "s_suppkey"), balance)),
            ("Part", lambda: self._pairs(t("part"), _iri("P", "p_partkey"), F.lit("Part"))),
            ("Type_", lambda: self._pairs(t("part"), _iri("P", "p_partkey"), F.concat(F.lit("Type_"), F.col("p_type")))),
        ]
        if of is None:
            chosen = [make() for _, make in parts]
        else:
            chosen = [make() for k, make in parts if of == k or k.endswith("_") and of.startswith(k) or k == "Bal" and of.endswith("Bal")]
            chosen = chosen or [parts[0][1]()]
        out = chosen[0]
        for c in chosen[1:]:
            out = out.unionByName(c)
        return out if of is None else out.where(F.col("o") == of)

    def property(self, p: str) -> DataFrame:
        t, pairs = self.table, self._pairs
        makers = {
            "type": self.types,
            "name": lambda: pairs(t("region"), _iri("R", "r_regionkey"), F.col("r_name")),
            "inRegion": lambda: pairs(t("nation"), _iri("N", "n_nationkey"), _iri("R", "n_regionkey")),
            "operatesIn": lambda: pairs(t("supplier"), _iri("S", "s_suppkey"), _iri("N", "s_nationkey")),
            "basedIn": lambda: pairs(t("customer"), _iri("C", "c_custkey"), _iri("N", "c_nationkey")),
            "contact": lambda: pairs(t("customer"), _iri("C", "c_custkey"), F.col("c_name")).unionByName(pairs(t("supplier"), _iri("S", "s_suppkey"), F.col("s_name"))),
            "supplies": lambda: pairs(t("lineitem").select("l_suppkey", "l_partkey").distinct(), _iri("S", "l_suppkey"), _iri("P", "l_partkey")),
            "bought": lambda: pairs(self._sales().select("o_custkey", "l_partkey").distinct(), _iri("C", "o_custkey"), _iri("P", "l_partkey")),
            "servedBy": lambda: pairs(self._sales().select("o_custkey", "l_suppkey").distinct(), _iri("C", "o_custkey"), _iri("S", "l_suppkey")),
            "shippedFrom": self._shipped,
            "orderedBy": lambda: pairs(t("orders"), _iri("O", "o_orderkey"), _iri("C", "o_custkey")),
            "status": lambda: pairs(t("orders"), _iri("O", "o_orderkey"), F.col("o_orderstatus")),
            "priority": lambda: pairs(t("orders"), _iri("O", "o_orderkey"), F.col("o_orderpriority")),
            "orderDay": lambda: pairs(t("orders"), _iri("O", "o_orderkey"), F.unix_micros(F.col("o_orderdate").cast("timestamp"))),
            "ofOrder": lambda: pairs(t("lineitem"), _line(), _iri("O", "l_orderkey"), True),
            "ofPart": lambda: pairs(t("lineitem"), _line(), _iri("P", "l_partkey"), True),
            "fromSupplier": lambda: pairs(t("lineitem"), _line(), _iri("S", "l_suppkey"), True),
            "flag": lambda: pairs(t("lineitem"), _line(), F.col("l_returnflag"), True),
            "linksTo": lambda: pairs(t("pages"), _iri("G", "page_id"), F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), 1)), True),
            "kind": lambda: pairs(t("events"), _iri("E", "event_id"), F.col("event_type")),
            "byUser": lambda: pairs(t("events"), _iri("E", "event_id"), F.col("user_id")),
            "lang": lambda: pairs(t("documents"), _iri("D", "doc_id"), F.col("lang")),
            "source": lambda: pairs(t("documents"), _iri("D", "doc_id"), F.col("source")),
            "quality": lambda: pairs(t("labels"), _iri("D", "doc_id"), F.col("quality")),
            "toxic": lambda: pairs(t("labels"), _iri("D", "doc_id"), F.col("toxic")),
            "next": self._next,
            "inConv": lambda: pairs(t("conversations"), _iri("T", "conv_id", "turn"), _iri("V", "conv_id")),
            "role": lambda: pairs(t("conversations"), _iri("T", "conv_id", "turn"), F.col("role")),
            "onHost": lambda: pairs(t("pages"), _iri("G", "page_id"), F.regexp_extract("url", "://([^/?#]+)", 1)),
            "label": lambda: pairs(t("embeddings"), _iri("X", "vec_id"), F.col("label")),
            "itemText": lambda: pairs(t("benchmark"), _iri("I", "item_id"), F.col("text")),
        }
        if p not in makers:
            raise KeyError(f"no property {p!r}")
        return makers[p]()

    def _shipped(self) -> DataFrame:
        supplier = self.table("supplier").select("s_suppkey", "s_nationkey")
        nation = self.table("nation").select("n_nationkey", "n_regionkey")
        # A supplier's region is looked up for each line: customer-supplier pairs are hardly fewer than lines, and
        # to make them distinct first would move them all; customers and regions are few.
        sales = self._sales().select("o_custkey", "l_suppkey")
        at = sales.join(supplier, sales["l_suppkey"] == supplier["s_suppkey"]).join(nation, F.col("s_nationkey") == F.col("n_nationkey"))
        return self._pairs(at.select("o_custkey", "n_regionkey").distinct(), _iri("C", "o_custkey"), _iri("R", "n_regionkey"))

    def _next(self) -> DataFrame:
        a = self.table("conversations").select("conv_id", "turn")
        b = a.select(F.col("conv_id").alias("c2"), F.col("turn").alias("t2"))
        j = a.join(b, (a["conv_id"] == b["c2"]) & (b["t2"] == a["turn"] + 1))
        return self._pairs(j, _iri("T", "conv_id", "turn"), _iri("T", "c2", "t2"))

    def triples(self, properties=CORE) -> DataFrame:
        """(s, p, o, o_kind) of the properties, as a set."""
        out = None
        for p in properties:
            own = self.property(p).select("s", F.lit(p).alias("p"), "o", F.lit("lit" if p in LITERAL else "iri").alias("o_kind"))
            out = own if out is None else out.unionByName(own)
        return out.dropDuplicates(["s", "p", "o"])

    def share_sales(self) -> None:
        """From now on each line is joined with its order once, for all properties that need the pairs."""
        make = self._sales
        held: list[DataFrame] = []

        def sales() -> DataFrame:
            if not held:
                with small_sides_hashed(self.spark):
                    held.append(written(make().select("o_custkey", "l_partkey", "l_suppkey"), "sales"))
            return held[0]

        self._sales = sales

    def leaf(self, pattern: TriplePattern, placement: str = "s") -> DataFrame:
        """Bindings of one pattern, a column for each variable."""
        if isinstance(pattern.p, Var):
            df = self.triples(EVERY).drop("o_kind")
        elif pattern.p.value == "type" and not isinstance(pattern.o, Var):
            df = self.types(pattern.o.value)
        else:
            df = self.property(pattern.p.value)
        return bind(df, pattern)


@contextmanager
def small_sides_hashed(spark: SparkSession):
    """Within: a join whose smaller side turns out to be small in every partition hashes that side and sorts neither."""
    key, least = "spark.sql.adaptive.maxShuffledHashJoinLocalMapThreshold", "spark.sql.adaptive.advisoryPartitionSizeInBytes"
    before = spark.conf.get(key)
    spark.conf.set(key, spark.conf.get(least))
    try:
        yield
    finally:
        spark.conf.set(key, before)


def collect_stats(triples: DataFrame) -> dict[str, tuple[int, int, int]]:
    """Triples, distinct subjects and objects by property, in one aggregation; class sizes
    under ``type/<class>``. The driver gets a row for each property and class.
    """
    own = F.when(F.col("p") == "type", F.concat(F.lit("type/"), F.col("o")))
    rows = triples.select("s", "o", F.explode(F.filter(F.array(F.col("p"), own), lambda x: x.isNotNull())).alias("p"))
    found = rows.groupBy("p").agg(F.count("*").alias("n"), F.approx_count_distinct("s").alias("ns"), F.approx_count_distinct("o").alias("no")).collect()
    return {r["p"]: (r["n"], r["ns"], r["no"]) for r in found}


_STATS: dict[str, dict[str, tuple[int, int, int]]] = {}


def stats_for(spark: SparkSession, sf_dir: str) -> dict[str, tuple[int, int, int]]:
    """Statistics of the core properties, gathered once for each folder and application."""
    key = f"{spark.sparkContext.applicationId}|{sf_dir}"
    if key not in _STATS:
        _STATS[key] = collect_stats(TripleView(spark, sf_dir).triples())
    return _STATS[key]


def estimates_for(query: BgpQuery, stats: dict[str, tuple[int, int, int]]) -> Estimates:
    """Pattern sizes: files by property (by class for type); constants divide by distinct counts."""
    out = {}
    for i, p in enumerate(query.patterns):
        if isinstance(p.p, Var):
            n, ns, no = (sum(x[k] for key, x in stats.items() if "/" not in key) for k in range(3))
        elif p.p.value == "type" and not isinstance(p.o, Var):
            n, ns, no = stats.get(f"type/{p.o.value}", (0, 1, 1))
        else:
            n, ns, no = stats.get(p.p.value, (0, 1, 1))
        rows = float(n)
        if not isinstance(p.s, Var):
            rows /= max(1, ns)
        if not isinstance(p.o, Var) and not (not isinstance(p.p, Var) and p.p.value == "type"):
            rows /= max(1, no)
        distinct = {}
        for k, d in (("s", ns), ("o", no), ("p", len(stats))):
            t = getattr(p, k)
            if isinstance(t, Var):
                distinct[t.name] = min(float(d), max(1.0, rows))
        out[i] = PatternStats(rows, float(n), distinct)
    return Estimates(out)
