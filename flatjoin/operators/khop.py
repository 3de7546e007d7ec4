"""A k-hop forward store and its one heuristic plan.

Every subject has a home part. A part holds the triples within ``k`` forward steps of the
subjects that live there, each triple once, so the store has at most ``parts`` copies of a
triple. A fragment (patterns whose subjects lie within k-1 steps of one root) is answered inside
each part without an exchange; a root is answered at home only. Fragments are joined left to
right by reduce joins, without a cost model.

``HopStore`` holds any triples in one table. ``PropertyHops`` is loaded by property and by the step
over which a part comes to a triple, beside a three-way store whose subject copies it reads.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable, Mapping, Sequence
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from flatjoin.model.query import BgpQuery, Lit, Var

from .execute import COPARTITION, LISTED_ROWS, dealt, fixed_by, listed, unlisted
from .store import PropertyStore, bind, open_writers
from flatjoin.sources.storage import written

PART = "home part"

#: A subject's objects go to lists of so many at most, so that no subject makes a row of any size.
LIST_ROWS = 1024

#: What meets a hub is dealt in so many lists for each value; there is no estimate of its rows.
HUB_LISTS = 1024


@dataclass(frozen=True)
class Fragment:
    root: str
    patterns: tuple[int, ...]


@dataclass(frozen=True)
class HopStore:
    spark: SparkSession
    name: str
    parts: int
    hops: int

    def table(self) -> DataFrame:
        return self.spark.table(self.name)

    def scan(self, p: str | None, step: str | None, tied: bool, only: Sequence[DataFrame] = ()) -> DataFrame:
        """Triples by part, of one property or all; without a ``step`` those at home. ``only``: subjects to read."""
        df = keep(self.table(), only)
        df = df.where(home(F.col("s"), self.parts) == F.col("part")) if step is None else df
        return df if p is None else df.where(F.col("p") == p)

    def drop(self) -> None:
        self.spark.sql(f"DROP TABLE IF EXISTS {self.name}")


class PropertyHops:
    """The two-hop store by property: what is at home, and what a part reaches over one property.

    A table is written when a fragment first reads it. Rows come from a copy that is bucketed by
    subject and go to their part's files as they are read, so a load moves nothing but the list of
    the subjects that each part reaches. What is reached lies in many parts, so it is kept as lists
    of a subject's objects, ``LIST_ROWS`` at most in a list, each one string (``packed``).

    A part's number is one whose hash is its bucket: parts and buckets are one to one.
    """

    hops = 2

    def __init__(self, store: PropertyStore, parts: int = 8):
        if not 0 < parts < 63:
            raise ValueError("a bit map of the parts has 1 to 62 bits")
        self.spark, self.store, self.parts = store.spark, store, parts
        self.numbers = F.array(*map(F.lit, part_numbers(store.spark, parts)))
        self.prefix = f"hops_{uuid.uuid4().hex}"
        self._written: dict[tuple[str, str | None], str] = {}
        self._reached: dict[str, DataFrame] = {}

    def reached(self, step: str) -> DataFrame:
        """(s, held): the subjects that ``step`` leads to, with a bit for each part that they are reached from."""
        if step not in self._reached:
            bit = F.call_function("shiftleft", F.lit(1).cast("bigint"), home(F.col("s"), self.parts))
            at = self.spark.table(self.store.name(step)).select(F.col("o").alias("s"), bit.alias("bit"))
            self._reached[step] = written(at.groupBy("s").agg(F.bit_or("bit").alias("held")), "reached")
        return self._reached[step]

    def scan(self, p: str | None, step: str | None, tied: bool, only: Sequence[DataFrame] = ()) -> DataFrame:
        """(part, s, o) of a property: at home, or reached over ``step``. What is joined with reached
        triples (``tied``) lies by part; else the subject copy serves. ``only``: subjects to read, sent to the scan."""
        if p is None:
            raise ValueError("a property-wise store needs the property")
        df = self.spark.table(self.store.name(p))
        at_home = F.get(self.numbers, home(F.col("s"), self.parts)).alias("part")
        if step is None and not tied:
            return keep(df.select(at_home, "s", "o"), only)
        if (p, step) not in self._written:
            if step is None:
                df = df.select(at_home, "s", "o")
            else:
                held = F.filter(F.sequence(F.lit(0), F.lit(self.parts - 1)), lambda k: F.getbit("held", k) == 1)
                # A copy has a subject's rows one after another, ordered by hash: so they stay, and no strings are compared.
                run = F.call_function("div", F.monotonically_increasing_id(), F.lit(LIST_ROWS))
                df = df.select("s", "o", run.alias("run")).groupBy(F.xxhash64("s").alias("hash"), "s", "run").agg(packed("o").alias("os"))
                df = df.join(self.reached(step), "s").select(F.explode(F.transform(held, lambda k: F.get(self.numbers, k))).alias("part"), "s", "os")
            name = f"{self.prefix}_{p.lower()}_{'home' if step is None else 'over_' + step.lower()}"
            with open_writers(self.spark, self.parts):
                df.write.bucketBy(self.parts, "part").mode("overwrite").saveAsTable(name)
            self._written[p, step] = name
        df = keep(self.spark.table(self._written[p, step]), only)
        return df if step is None else df.select("part", "s", F.explode(F.split("os", "\n", -1)).alias("o")).withColumn("o", unescaped("o"))

    def drop(self) -> None:
        for name in self._written.values():
            self.spark.sql(f"DROP TABLE IF EXISTS {name}")
        self._written.clear()
        self._reached.clear()


def packed(column: str) -> Column:
    """A group's strings as one, joined by line breaks; those inside them, and backslashes, are escaped."""
    escaped = F.replace(F.replace(F.col(column), F.lit("\\"), F.lit("\\b")), F.lit("\n"), F.lit("\\n"))
    return F.concat_ws("\n", F.collect_list(escaped))


def unescaped(column: str) -> Column:
    """A string of a ``packed`` one, which is split at its line breaks."""
    plain = F.replace(F.replace(F.col(column), F.lit("\\n"), F.lit("\n")), F.lit("\\b"), F.lit("\\"))
    return F.when(F.contains(F.col(column), F.lit("\\")), plain).otherwise(F.col(column))


def keep(df: DataFrame, only: Sequence[DataFrame]) -> DataFrame:
    """The rows whose s is in all of ``only``, which are sent."""
    for few in only:
        df = among(df, few, "s")
    return df


def among(df: DataFrame, few: DataFrame, column: str) -> DataFrame:
    """The rows whose ``column`` is in ``few``, which is sent. Most rows to drop are dropped by a number,
    which is found faster than a string; what that keeps is compared as it is."""
    numbers = few.select(F.xxhash64(column).alias("number"))
    df = df.join(F.broadcast(numbers), F.xxhash64(df[column]) == numbers["number"], "left_semi")
    return df.join(F.broadcast(few), column, "left_semi")


def part_numbers(spark: SparkSession, parts: int) -> list[int]:
    """A number for each part such that a table bucketed by it into ``parts`` has one part in a bucket.

    The numbers from 0 would share buckets: those of 0 to 7 are in 5 of 8, three of them in one.
    """
    most = 64 * parts
    while True:
        rows = spark.range(most).select(F.col("id").cast("int").alias("k")).select("k", F.pmod(F.hash("k"), F.lit(parts)).alias("b"))
        found = {r["b"]: r["k"] for r in rows.groupBy("b").agg(F.min("k").alias("k")).collect()}
        if len(found) == parts:
            return [found[b] for b in range(parts)]
        most *= 2


def home(subject: Column, parts: int) -> Column:
    return F.pmod(F.xxhash64(subject), F.lit(parts)).cast("int")


def write_hop_store(triples: DataFrame, k: int = 2, parts: int = 8, name: str | None = None) -> HopStore:
    """Triples by part: those of a part's own subjects, then of what they point at, k-1 times."""
    name = name or f"hops_{uuid.uuid4().hex}"
    spo = triples.select("s", "p", "o")
    # Which subjects a part holds is settled first, so no triple is ever compared to another.
    own = spo.select(home(F.col("s"), parts).alias("part"), "s").distinct()
    members = own
    for _ in range(k - 1):
        # A part asks for a subject once, however many of its triples point there.
        own = own.join(spo, "s").select("part", F.col("o").alias("s")).distinct()
        members = members.unionByName(own).distinct()
    held = members.join(spo, "s").select("part", "s", "p", "o").repartition(parts, "part")
    held.write.partitionBy("p").bucketBy(parts, "part").sortBy("s").mode("overwrite").saveAsTable(name)
    return HopStore(triples.sparkSession, name, parts, k)


def fragments(query: BgpQuery, k: int = 2) -> list[Fragment]:
    """Disjoint fragments, the largest first; a fragment's patterns hang together."""
    left = set(range(len(query.patterns)))
    out = []
    while left:
        best = Fragment("", ())
        for root in sorted({str(query.patterns[i].s) for i in left}):
            reach, front = {root}, {root}
            for _ in range(k - 1):
                front = {str(query.patterns[i].o) for i in left if str(query.patterns[i].s) in front and not isinstance(query.patterns[i].o, Lit)} - reach
                reach |= front
            own = _connected(query, [i for i in sorted(left) if str(query.patterns[i].s) in reach], root)
            if len(own) > len(best.patterns):
                best = Fragment(root, own)
        out.append(best)
        left -= set(best.patterns)
    return out


def _connected(query: BgpQuery, own: list[int], root: str) -> tuple[int, ...]:
    """The patterns in an order that starts at the root and always shares a variable: what only
    filters comes first, then the root's other patterns, then the next step's."""
    first = next(i for i in own if str(query.patterns[i].s) == root)
    order, have = [first], set(query.variable_sets[first])
    while True:
        more = [i for i in own if i not in order and query.variable_sets[i] & have]
        if not more:
            return tuple(order)
        best = min(more, key=lambda i: (not query.variable_sets[i] <= have, str(query.patterns[i].s) != root, i))
        order.append(best)
        have |= query.variable_sets[best]


Filters = Mapping[int, DataFrame]


def filters(query: BgpQuery, rows: Callable[[int], float], most: float) -> list[int]:
    """The patterns of one variable, of at most ``most`` rows, that filter wider patterns at the scan.

    They are answered by that, wherever their variable is in a wider pattern. A pattern whose
    object is a subject too leads to others and is no filter.
    """
    subjects = {p.s for p in query.patterns}
    wide = frozenset().union(*(vs for vs in query.variable_sets if len(vs) > 1))
    single = [i for i, vs in enumerate(query.variable_sets) if len(vs) == 1 and vs <= wide and query.patterns[i].o not in subjects]
    return [i for i in single if rows(i) <= most]


def run_fragment(query: BgpQuery, fragment: Fragment, store: HopStore | PropertyHops, wanted: frozenset[str] | None = None, by: Filters | None = None) -> DataFrame:
    """Answers of one fragment: joins within parts, exchanges none.

    ``wanted``: variables that others ask for. What neither they nor the fragment's later patterns
    need is dropped at once and the rest made distinct, inside the part too. ``by``: answers of
    ``filters``, sent to the scans of the patterns that have their variable.
    """
    store.spark.conf.set(COPARTITION, "false")
    out, have = None, frozenset()
    steps = {str(query.patterns[i].o): query.patterns[i].p for i in reversed(fragment.patterns) if str(query.patterns[i].s) == fragment.root}
    tied = any(str(query.patterns[i].s) != fragment.root for i in fragment.patterns)
    for k, i in enumerate(fragment.patterns):
        pattern = query.patterns[i]
        step = None if str(pattern.s) == fragment.root else getattr(steps.get(str(pattern.s)), "value", "")
        mine = {j: few for j, few in (by or {}).items() if query.variable_sets[j] <= query.variable_sets[i]}
        on_s = [j for j in mine if isinstance(pattern.s, Var) and query.variable_sets[j] == {pattern.s.name}]
        only = [mine[j].select(F.col(pattern.s.name).alias("s")) for j in on_s]
        df = store.scan(None if isinstance(pattern.p, Var) else pattern.p.value, step, tied, only)
        df = bind(df, pattern, (F.col("part").alias(PART),))
        for j, few in mine.items():
            if j not in on_s:
                (v,) = query.variable_sets[j]
                df = among(df, few, v)
        if out is not None:
            # The part is the same in a whole task: a sort by it first would compare whole rows.
            shared = sorted(set(out.columns) & set(df.columns) - {PART})
            out = out.join(df, [*shared, PART])
        out = df if out is None else out
        have |= query.variable_sets[i]
        if wanted is not None:
            kept = have & wanted.union(*(query.variable_sets[j] for j in fragment.patterns[k + 1 :]))
            if kept < have:
                out, have = out.select(PART, *sorted(kept)).distinct(), kept
    return out.drop(PART)


def run_k_hop(
    query: BgpQuery, store: HopStore | PropertyHops, by: Filters | None = None, single: Callable[[int], bool] | None = None, hub: Callable[[int, list[str]], bool] | None = None
) -> DataFrame:
    """Fragments joined left to right; a connected one next. ``by``: see ``run_fragment``.

    ``single``: whether a pattern's subject fixes its object for certain. ``hub``: whether a pattern can be
    sent and has many rows for each value of some variables; what meets it there is dealt in lists.
    """
    parts = [(f.root, [i for i in f.patterns if i not in (by or {})]) for f in fragments(query, store.hops)]
    left = [Fragment(root, _connected(query, own, root)) for root, own in parts if own]
    found = [(frozenset().union(*(query.variable_sets[i] for i in f.patterns)), f) for f in left]
    # Of each fragment its variables that the answer or another fragment has.
    open_parts = [(vs & frozenset(query.select).union(*(x for x, g in found if g is not f)), f) for vs, f in found]
    have, first = open_parts.pop(0)
    out = run_fragment(query, first, store, have, by)
    while open_parts:
        k = next((k for k, (vs, _) in enumerate(open_parts) if vs & have), 0)
        vs, f = open_parts.pop(k)
        df = run_fragment(query, f, store, vs, by)
        shared = sorted(have & vs)
        if shared and hub is not None and len(f.patterns) == 1 and hub(f.patterns[0], shared):
            own = [c for c in out.columns if c not in shared]
            out, df = listed(out, shared, own, LISTED_ROWS * HUB_LISTS) if own else dealt(out), F.broadcast(df)
        out = unlisted(out.join(df, shared)) if shared else out.crossJoin(df)
        have |= vs
        wanted = frozenset(query.select).union(*(x for x, _ in open_parts)) if open_parts else frozenset(query.select)
        if not have <= wanted:
            have &= wanted
            out = out.select(*sorted(have))
    out = out.select(*query.select)
    # Where what is asked for fixes every variable, answers of sets are one, too.
    return out if _fixes_all(query, single) else out.distinct()


def _fixes_all(query: BgpQuery, single: Callable[[int], bool] | None) -> bool:
    """Whether the select list fixes all variables; patterns are asked only where it could if each were single-valued."""
    every, leaves = frozenset().union(*query.variable_sets), range(len(query.patterns))
    if every <= frozenset(query.select):
        return True
    return single is not None and all(every <= fixed_by(query, query.select, leaves, test) for test in (lambda i: True, single))


def is_local(query: BgpQuery, k: int = 2) -> bool:
    return len(fragments(query, k)) == 1
