"""Logical plans as DataFrames: star joins, plan compilation and the query engine.

Spark joins two inputs at a time. A star on attributes A chains inner joins over inputs that
are hash-partitioned on A: the output stays partitioned on A, so k inputs cost at most k
exchanges and none between. Inputs that share more than A compare all shared columns; for that
Spark must accept a partitioning on A alone (``spark.sql.requireAllClusterKeysForCoPartition``,
a run-time setting; ``star_settings`` restores it).

Answers are sets. What a projection leaves is made distinct early where that shrinks it, on the
exchange that the next star needs anyway; the root is made distinct only if something was
projected away.
"""

from __future__ import annotations

import re
from collections.abc import Callable
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from flatjoin.graph.planner import MSC, CoverOption, PlannerLimits
from flatjoin.model.query import BgpQuery, RelAtom, Var, parse_bgp, split_components
from flatjoin.plans.logical import LogicalNode, LogicalPlan, plans_of, safe_plans
from flatjoin.plans.physical import TERM_BYTES, Estimates, choose_plan, group_jobs, plan_cost, translate
from flatjoin.sources.storage import estimated_bytes, written

MODES = ("auto", "shuffle", "broadcast", "bucketed")
BROADCAST_LIMIT = 32 << 20
COPARTITION = "spark.sql.requireAllClusterKeysForCoPartition"

#: A join of so many rows, and so many times its largest input's, is spread by rows and not by its few keys.
HUB_ROWS, HUB_GROWTH = 10_000_000, 16

#: The rows that are dealt to such a join in lists: so many, over all its keys, have a number in common.
LISTED, LISTED_ROWS = "listed rows", 1024

Leaf = Callable[[int, str], DataFrame]


@contextmanager
def star_settings(spark: SparkSession):
    """Within: stars on A need no second exchange for further shared columns. Restored after."""
    before = spark.conf.get(COPARTITION, "true")
    spark.conf.set(COPARTITION, "false")
    try:
        yield spark
    finally:
        spark.conf.set(COPARTITION, before)


def star_order(columns: list[list[str]], attributes: list[str], sizes: list[float]) -> list[int]:
    """Positions of inputs in join order: the largest streams, the others ascend by size.

    The first pair should share the star's attributes alone, so that the chain's partitioning
    is the one that every later input can meet.
    """
    order = sorted(range(len(columns)), key=lambda k: (-sizes[k], k))
    big, rest = order[0], sorted(order[1:], key=lambda k: (sizes[k], k))
    plain = [k for k in rest if set(columns[k]) & set(columns[big]) == set(attributes)]
    if plain:
        rest.remove(plain[0])
        rest.insert(0, plain[0])
    return [big, *rest]


def star_join(
    inputs: list[DataFrame], attributes: list[str], mode: str = "auto", partitions: int | None = None, sizes: list[float] | None = None, local: bool = False,
    columns: list[list[str]] | None = None,
) -> DataFrame:
    """Natural n-ary inner join of inputs that all have ``attributes``.

    ``auto`` lets Catalyst broadcast what it knows to be small and exchanges each other input
    once at most; co-located copies are not moved. ``shuffle`` exchanges every input on A.
    ``bucketed`` does so too unless the inputs are co-located (``local``). ``broadcast`` sends all
    inputs below the limit to the largest.
    """
    if mode not in MODES:
        raise ValueError(f"mode {mode!r} is none of {MODES}")
    spark = inputs[0].sparkSession
    sizes = sizes or [float(estimated_bytes(d)) for d in inputs]
    columns = columns or [d.columns for d in inputs]
    order = star_order(columns, attributes, sizes)
    inputs, columns = [inputs[k] for k in order], [columns[k] for k in order]
    spark.conf.set(COPARTITION, "false")
    if mode == "broadcast":
        inputs = inputs[:1] + [F.broadcast(d) if estimated_bytes(d) <= BROADCAST_LIMIT else d for d in inputs[1:]]
    elif mode == "shuffle" or mode == "bucketed" and not local or mode == "auto" and not local and _tangled(columns, attributes):
        n = partitions or int(spark.conf.get("spark.sql.shuffle.partitions"))
        inputs = [d.repartition(n, *attributes) for d in inputs]
    out, have = inputs[0], set(columns[0])
    for d, own in zip(inputs[1:], columns[1:]):
        out = out.join(d, sorted(have & set(own)))
        have |= set(own)
    return out


def spread_hubs(inputs: list[DataFrame], sizes: list[float], widths: list[int], partitions: int | None = None, lists: bool = False) -> list[DataFrame]:
    """Inputs of a join on few, frequent values: the largest dealt evenly, the others sent to it.

    Co-located copies would leave each value's answers to one task. Nothing changes where another
    input is beyond ``BROADCAST_LIMIT``. With ``lists`` the largest goes in lists of what no other input
    has, for ``unlisted`` after the join: a row of the others is found once for a list and its answers follow
    each other, so that the columns of an answer are runs and repeats, which pack well wherever it is written.
    """
    big = max(range(len(inputs)), key=lambda k: sizes[k])
    if any(sizes[k] * widths[k] * TERM_BYTES > BROADCAST_LIMIT for k in range(len(inputs)) if k != big):
        return inputs
    others = set().union(*(d.columns for k, d in enumerate(inputs) if k != big))
    keys = [c for c in inputs[big].columns if c in others]
    own = [c for c in inputs[big].columns if c not in others]
    return [(listed(d, keys, own, sizes[big], partitions) if lists and own else dealt(d, partitions)) if k == big else F.broadcast(d) for k, d in enumerate(inputs)]


def listed(df: DataFrame, keys: list[str], own: list[str], rows: float, partitions: int | None = None) -> DataFrame:
    """Lists of ``own`` by ``keys`` and by a number that the row itself gives, dealt evenly; for ``unlisted``."""
    number = F.pmod(F.xxhash64(*own), F.lit(max(1, round(rows / LISTED_ROWS)))).alias("number")
    dealt_rows = dealt(df.select(*keys, *own, number), partitions, *keys, "number")
    return dealt_rows.groupBy(*keys, "number").agg(F.collect_list(F.struct(*own)).alias(LISTED)).drop("number")


def unlisted(df: DataFrame) -> DataFrame:
    return df.select(*(c for c in df.columns if c != LISTED), F.inline(LISTED)) if LISTED in df.columns else df


def dealt(df: DataFrame, partitions: int | None = None, *columns: str) -> DataFrame:
    """Rows dealt evenly, or by columns, to as many tasks as a shuffle has, and as can run at once."""
    session = df.sparkSession
    return df.repartition(partitions or max(int(session.conf.get("spark.sql.shuffle.partitions")), session.sparkContext.defaultParallelism), *columns)


def _tangled(columns: list[list[str]], attributes: list[str]) -> bool:
    """Whether the first pair shares more than A while a later input does not: Spark alone
    would partition the pair on all it shares and move its result again."""
    return len(columns) > 2 and set(columns[0]) & set(columns[1]) > set(attributes)


def compile_plan(
    plan: LogicalPlan, leaf: Leaf, mode: str = "auto", materialize: bool = False, partitions: int | None = None, estimates: Estimates | None = None, sets: bool = False,
    by: dict[int, tuple[int, ...]] | None = None, single: Callable[[int], bool] | None = None,
) -> DataFrame:
    """DataFrame of a plan's answer: set semantics, columns in the order of the select list.

    ``materialize`` writes every join's result, which models a job for each join. ``estimates``
    order the inputs of a star and say where an early distinct pays. ``sets``: leaves have no
    repeated rows. ``by``: the patterns of one variable, small enough to be sent, whose values
    alone are read of a wider pattern (``plans.physical.reducers``). ``single``: whether a pattern's
    subject fixes its object for certain; a projection that keeps what fixes the rest repeats no row.
    """
    done: dict[tuple[LogicalNode, frozenset[str]], DataFrame] = {}
    physical = translate(plan)
    placed = {}
    for n in physical.nodes:
        if n.kind == "map_join":
            for i in n.inputs:
                for s in i.walk():
                    if s.kind == "scan":
                        placed.setdefault((n.logical, s.logical), s.placement)

    unique: dict[tuple[LogicalNode, LogicalNode | None], bool] = {}

    def visit(node: LogicalNode, above: LogicalNode | None) -> DataFrame:
        if node.kind == "match":
            out = leaf(node.pattern, placed.get((above, node), ""))
            for j in (by or {}).get(node.pattern, ()):
                out = out.join(F.broadcast(leaf(j, "")), sorted(plan.query.variable_sets[j]), "left_semi")
            return out
        key = (node, above.attributes if above is not None else frozenset())
        if key not in done:
            if node.kind == "join":
                parts = [visit(i, node) for i in node.inputs]
                local = all(_base(i).kind == "match" for i in node.inputs)
                sizes = [estimates.rows(i) for i in node.inputs] if estimates else None
                if (mode == "auto" or mode == "bucketed" and local) and sizes and estimates.rows(node) >= max(HUB_ROWS, HUB_GROWTH * max(sizes)):
                    parts = spread_hubs(parts, sizes, [len(i.output) for i in node.inputs], partitions, True)
                out = unlisted(star_join(parts, sorted(node.attributes), mode, partitions, sizes, local, [sorted(i.output & set(d.columns)) for i, d in zip(node.inputs, parts)]))
                out = written(out, "join") if materialize and node is not _base(plan.root) else out
            elif node.kind == "select":
                out = visit(node.inputs[0], above)  # residual equalities are join keys already
            else:
                out = visit(node.inputs[0], above).select(*sorted(node.attributes))
                known = is_set(node, above)
                if above is not None and estimates and not known and (estimates.shrinks(node) or sets and small(node)):
                    out = _distinct(out, node.output, sorted(above.attributes), partitions)
                    unique[node, above] = True
            if _base(node).kind == "match":
                return out  # scanned anew for each consumer, maybe from another copy
            done[key] = out
        return done[key]

    def is_set(node: LogicalNode, above: LogicalNode | None) -> bool:
        """Whether a node's rows cannot repeat: leaves are sets, a natural join of sets is one, and so
        is a projection whose columns fix the others by the patterns below."""
        if node.kind == "match":
            return sets
        if (node, above) not in unique:
            below = node if node.kind == "join" else above
            held = all(is_set(i, below) for i in node.inputs)
            if node.kind == "project":
                held = held and node.inputs[0].output <= fixed_by(plan.query, node.attributes, node.leaves, single)
            unique[node, above] = held
        return unique[node, above]

    def small(node: LogicalNode) -> bool:
        """Whether making a node's rows distinct costs little beside a final distinct that it can save."""
        return estimates.rows(node.inputs[0]) < 0.25 * estimates.rows(plan.root)

    root = visit(plan.root, None)
    if not plan.query.select:
        return root.limit(1).select()
    out = root.select(*plan.query.select)
    if is_set(plan.root, None) and plan.root.output <= fixed_by(plan.query, plan.query.select, plan.root.leaves, single):
        return out
    return out.distinct()


def fixed_by(query: BgpQuery, columns, leaves, single: Callable[[int], bool] | None) -> frozenset[str]:
    """The variables that ``columns`` fix in the answers of some patterns: a single-valued pattern
    with a known subject fixes its object. A pattern is asked only where it could add something."""
    known, left = set(columns), [i for i in sorted(leaves) if single is not None and isinstance(getattr(query.patterns[i], "o", None), Var)]
    while True:
        new = next((i for i in left if query.patterns[i].o.name not in known and (not isinstance(query.patterns[i].s, Var) or query.patterns[i].s.name in known) and single(i)), None)
        if new is None:
            return frozenset(known)
        known.add(query.patterns[new].o.name)


def _distinct(df: DataFrame, columns: frozenset[str], attributes: list[str], partitions: int | None) -> DataFrame:
    """Distinct rows, partitioned as the star on ``attributes`` wants them: one exchange for both."""
    if columns == set(attributes):
        return df.distinct()
    n = partitions or int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return df.repartition(n, *attributes).distinct()


def _base(node: LogicalNode) -> LogicalNode:
    return _base(node.inputs[0]) if node.kind in ("select", "project") else node


def relation_leaf(spark: SparkSession, table: Callable[[str], DataFrame], query: BgpQuery) -> Leaf:
    """Leaves of atoms over named tables: constants filter, variables rename columns."""

    def leaf(i: int, placement: str) -> DataFrame:
        atom = query.patterns[i]
        df = table(atom.table)
        first: dict[str, str] = {}
        for c, t in atom.columns:
            if not isinstance(t, Var):
                df = df.where(F.col(c) == F.lit(getattr(t, "value", t)))
            elif t.name in first:
                df = df.where(F.col(c) == F.col(first[t.name]))
            else:
                first[t.name] = c
        return df.where(" and ".join(f"`{c}` is not null" for c in first.values()) or "true").select(*(F.col(c).alias(v) for v, c in first.items()))

    return leaf


def evaluate_naive(query: BgpQuery, leaf: Leaf) -> DataFrame:
    """Reference answer: pattern after pattern in a connected order, no planning."""
    left = list(range(len(query.patterns)))
    out, have = None, set()
    while left:
        i = next((i for i in left if query.variable_sets[i] & have), left[0])
        left.remove(i)
        df = leaf(i, "")
        if out is None:
            out = df
        else:
            shared = sorted(set(out.columns) & set(df.columns))
            out = out.join(df, shared) if shared else out.crossJoin(df)
        have |= query.variable_sets[i]
    return out.select(*query.select).distinct()


def combine_components(answers: list[DataFrame]) -> DataFrame:
    """Product of the answers of unconnected parts, the smaller estimates first."""
    ordered = sorted(answers, key=estimated_bytes)
    out = ordered[0]
    for d in ordered[1:]:
        out = d.crossJoin(out)
    return out


def exchanges(df: DataFrame) -> int:
    """Shuffle exchanges of the initial physical plan (broadcasts not counted)."""
    text = df._jdf.queryExecution().executedPlan().toString()
    text = text.split("== Initial Plan ==")[-1]
    return len(re.findall(r"(?<!Broadcast)(?<!Reused)\bExchange (?:hash|range|round|Single|Rebalance)", text, re.IGNORECASE))


class BgpEngine:
    """Text in, answer out: parse, split, plan, choose, compile."""

    def __init__(self, spark: SparkSession, leaf_of: Callable[[BgpQuery], Leaf], estimates_of: Callable[[BgpQuery], Estimates], limits: PlannerLimits | None = None):
        self.spark, self.leaf_of, self.estimates_of = spark, leaf_of, estimates_of
        self.limits = limits or PlannerLimits(max_plans=5000, max_seconds=10)

    def plan(self, query: BgpQuery, option: CoverOption = MSC, by: str = "cost") -> LogicalPlan:
        plans, _ = safe_plans(query, self.limits) if option == MSC else plans_of(query, option, self.limits)
        return choose_plan(plans, self.estimates_of(query), by)

    def answer(self, query: BgpQuery, option: CoverOption = MSC, mode: str = "auto", by: str = "cost") -> DataFrame:
        parts = split_components(query)
        answers = [compile_plan(self.plan(q, option, by), self.leaf_of(q), mode, estimates=self.estimates_of(q)) for q in parts]
        return combine_components(answers).select(*query.select) if len(answers) > 1 else answers[0]

    def sql_bgp(self, text: str, option: CoverOption = MSC, mode: str = "auto") -> DataFrame:
        return self.answer(parse_bgp(text), option, mode)

    def explain_bgp(self, text: str, option: CoverOption = MSC) -> str:
        """Search, logical plan, operators, jobs, cost and Spark's plan as text."""
        out = []
        for query in split_components(parse_bgp(text)):
            plans, found = safe_plans(query, self.limits) if option == MSC else plans_of(query, option, self.limits)
            estimates = self.estimates_of(query)
            plan = choose_plan(plans, estimates)
            physical = translate(plan)
            df = compile_plan(plan, self.leaf_of(query), estimates=estimates)
            out += [
                f"option {found.option.name}{' (fallback)' if found.fallback else ''}, plans {len(plans)}{' (truncated)' if found.truncated else ''}",
                f"steps {plan.steps}, height {plan.height}",
                f"logical {plan.canonical}",
                "operators " + ", ".join(n.kind for n in physical.nodes),
                f"jobs {group_jobs(physical).label}, cost {plan_cost(physical, estimates):.0f}",
                df._jdf.queryExecution().toString(),
            ]
        return "\n".join(out)


__all__ = ["BgpEngine", "RelAtom", "compile_plan", "combine_components", "evaluate_naive", "exchanges", "relation_leaf", "star_join", "star_settings"]
