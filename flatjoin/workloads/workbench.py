"""The experiment workload over written stores: plan families, options, measures.

Stores are kept for each application and folder: the three-way store with co-located copies, a
copy of a property written when a plan first reads it, and a k-hop store loaded by property and step
(of all properties at once, for queries with a variable in a property's place). Every family reads the same store, so they differ in their plans alone.
"""

from __future__ import annotations

import re
import time
from functools import lru_cache, partial

from pyspark.sql import DataFrame, SparkSession

from flatjoin.graph.planner import OPTIONS, PlannerLimits
from flatjoin.model.query import BgpQuery, Var
from flatjoin.operators.execute import BROADCAST_LIMIT, HUB_GROWTH, compile_plan, exchanges, star_settings
from flatjoin.operators.khop import HopStore, PropertyHops, filters, run_k_hop, write_hop_store
from flatjoin.operators.store import PropertyStore
from flatjoin.plans import baselines
from flatjoin.plans.logical import LogicalPlan, plans_of, safe_plans
from flatjoin.plans.physical import TERM_BYTES, Estimates, choose_plan, reduced_estimates, reducers

from . import bgp
from .triples import CORE, DISTINCT, TripleView, collect_stats, estimates_for

#: Plans over the store, then what runs in another way.
PLANS = ("flat", "bushy", "linear", "first_level", "left_deep", "greedy", "indexed", "fragments", "chain_star_dp")
FAMILIES = (*PLANS, "k_hop", "sql")
LIMITS = PlannerLimits(max_plans=5000, max_seconds=20)
OPTION_LIMITS = PlannerLimits(max_plans=2000, max_seconds=10)


def family_plan(family: str, query: BgpQuery, estimates: Estimates) -> LogicalPlan:
    makers = {
        "flat": lambda: choose_plan(safe_plans(query, LIMITS)[0], estimates),
        "bushy": lambda: baselines.best_bushy(query, estimates),
        "linear": lambda: baselines.best_linear(query, estimates),
        "first_level": lambda: baselines.first_level_nary(query, estimates),
        "left_deep": lambda: baselines.nary_left_deep(query),
        "greedy": lambda: baselines.greedy_flat(query),
        "indexed": lambda: baselines.indexed_left_deep(query, estimates),
        "fragments": lambda: baselines.fragment_then_binary(query, estimates),
        "chain_star_dp": lambda: baselines.chain_star_dp(query, estimates),
    }
    if family not in makers:
        raise ValueError(family)
    return makers[family]()


class Workbench:
    def __init__(self, spark: SparkSession, sf_dir: str, buckets: int = 8):
        self.spark, self.sf_dir, self.buckets = spark, sf_dir, buckets
        view = TripleView(spark, sf_dir)
        view.share_sales()
        self.store = PropertyStore(spark, view.property, CORE, buckets, DISTINCT)
        self._stats: dict[str, tuple[int, int, int]] = {}
        self._hops: dict[bool, HopStore | PropertyHops] = {}
        self._plans: dict[tuple[str, str], LogicalPlan] = {}

    def properties(self, query: BgpQuery) -> frozenset[str]:
        """What a query names; all properties where a variable stands for one."""
        named = [p.p for p in query.patterns]
        return frozenset(CORE) if any(isinstance(p, Var) for p in named) else frozenset(p.value for p in named) & frozenset(CORE)

    def stats_of(self, properties) -> dict[str, tuple[int, int, int]]:
        """Statistics of these properties; what is known already is not counted again."""
        missing = sorted(p for p in properties if p not in self._stats)
        if missing:
            self._stats |= dict.fromkeys(missing, (0, 1, 1)) | collect_stats(self.store.triples(missing))
        return {k: v for k, v in self._stats.items() if k.split("/")[0] in properties}

    @property
    def stats(self) -> dict[str, tuple[int, int, int]]:
        return self.stats_of(CORE)

    def hops(self, query: BgpQuery) -> HopStore | PropertyHops:
        """The two-hop store: by property and step, or whole where a variable stands for a property."""
        whole = any(isinstance(p.p, Var) or p.p.value not in CORE for p in query.patterns)
        if whole not in self._hops:
            self._hops[whole] = write_hop_store(self.store.triples(CORE), 2, self.buckets) if whole else PropertyHops(self.store, self.buckets)
        return self._hops[whole]

    def hop_filters(self, query: BgpQuery) -> dict[int, DataFrame]:
        """The patterns of one variable that are small enough, by exact counts, to be sent to the scans."""
        single = [p.p for p, vs in zip(query.patterns, query.variable_sets) if len(vs) == 1]
        if any(isinstance(p, Var) for p in single):
            return {}
        leaf = lambda i: self.store.leaf(query.patterns[i], "s")
        return {i: leaf(i) for i in filters(query, lambda i: leaf(i).count(), BROADCAST_LIMIT / TERM_BYTES)}

    def hop_hub(self, query: BgpQuery, i: int, shared: list[str]) -> bool:
        """Whether a pattern is small enough to be sent and has many rows for a value of ``shared``, by exact counts."""
        if isinstance(query.patterns[i].p, Var):
            return False
        leaf = self.store.leaf(query.patterns[i], "s")
        n = leaf.count()
        return n * len(leaf.columns) * TERM_BYTES <= BROADCAST_LIMIT and n >= HUB_GROWTH * max(1, leaf.select(*shared).distinct().count())

    def single_valued(self, query: BgpQuery, i: int) -> bool:
        """Whether a pattern's subject fixes its object; counted only where the sketches leave it open."""
        p = query.patterns[i].p
        if isinstance(p, Var) or p.value not in CORE:
            return False
        n, subjects, _ = self.stats_of([p.value])[p.value]
        return n <= 1.25 * subjects and self.store.single_valued(p.value)

    def reducers(self, query: BgpQuery) -> dict[int, tuple[int, ...]]:
        return reducers(query, estimates_for(query, self.stats_of(self.properties(query))), BROADCAST_LIMIT)

    def estimates(self, query: BgpQuery) -> Estimates:
        return reduced_estimates(query, estimates_for(query, self.stats_of(self.properties(query))), self.reducers(query))

    def plan(self, name: str, family: str) -> LogicalPlan:
        if (name, family) not in self._plans:
            query = bgp.QUERIES[name]
            self._plans[name, family] = family_plan(family, query, self.estimates(query))
        return self._plans[name, family]

    def execute(self, plan: LogicalPlan, mode: str = "auto", materialize: bool = False) -> DataFrame:
        patterns = plan.query.patterns
        leaf = lambda i, placement: self.store.leaf(patterns[i], placement)
        return compile_plan(
            plan, leaf, mode, materialize, estimates=self.estimates(plan.query), sets=True,
            by=self.reducers(plan.query), single=lambda i: self.single_valued(plan.query, i),
        )

    def run(self, name: str, family: str, mode: str = "auto") -> DataFrame:
        query = bgp.QUERIES[name]
        if family == "k_hop":
            single, hub = (partial(ask, query) for ask in (self.single_valued, self.hop_hub))
            return run_k_hop(query, self.hops(query), self.hop_filters(query), single, hub)
        if family == "sql":
            return self.spark.sql(statement(query, self.store))
        return self.execute(self.plan(name, family), mode, materialize=family == "indexed")

    def measure_rows(self, plan: LogicalPlan) -> dict:
        """Exact rows of every join of a plan, by running each sub-plan (for tests and studies)."""
        out = {}
        for node in plan.root.joins:
            sub = LogicalPlan(BgpQuery(plan.query.patterns, tuple(sorted(node.output))), node, plan.steps)
            out[node] = self.execute(sub).count()
        return out

    def option_plan(self, name: str, option: str) -> tuple[LogicalPlan, bool, bool]:
        """(the option's cheapest plan, whether the search was cut, whether it fell back)."""
        query = bgp.QUERIES[name]
        plans, found = plans_of(query, OPTIONS[option], OPTION_LIMITS)
        return choose_plan(plans, self.estimates(query)), found.truncated, found.fallback


def statement(query: BgpQuery, store: PropertyStore) -> str:
    """The query as one SQL statement over the subject copy, for Spark's own optimizer."""
    tables, where, at = [], [], {}
    for i, p in enumerate(query.patterns):
        tables.append(f"{store.name(p.p.value)} t{i}")
        for k in "spo":
            t = getattr(p, k)
            if isinstance(t, Var):
                at.setdefault(t.name, []).append(f"t{i}.{k}")
            else:
                where.append(f"t{i}.{k} = '{str(t.value).replace(chr(39), chr(39) * 2)}'")
    where += [f"{a} = {b}" for places in at.values() for a, b in zip(places, places[1:])]
    chosen = ", ".join(f"{at[v][0]} AS {v}" for v in query.select)
    return f"SELECT DISTINCT {chosen} FROM {', '.join(tables)} WHERE {' AND '.join(where)}"


@lru_cache(maxsize=8)
def _bench(application: str, sf_dir: str, buckets: int) -> Workbench:
    return Workbench(SparkSession.getActiveSession(), sf_dir, buckets)


def workbench(spark: SparkSession, sf_dir: str, buckets: int = 8) -> Workbench:
    """The folder's stores, written at first use in this application."""
    made = _bench(spark.sparkContext.applicationId, sf_dir, buckets)
    return made


# --- measures of one run -------------------------------------------------------------------

SIZES = {"shuffle_bytes": "shuffle bytes written", "shuffle_rows": "shuffle records written", "spill_bytes": "spill size", "scan_rows": "number of output rows"}
_UNITS = {"B": 1, "KiB": 1 << 10, "MiB": 1 << 20, "GiB": 1 << 30, "TiB": 1 << 40}


def run_measures(df: DataFrame) -> dict[str, float]:
    """Seconds, rows, exchanges planned and run, bytes and rows shuffled, spill.

    The answer is counted; the figures come from the executed plan's own SQL metrics.
    """
    with star_settings(df.sparkSession):
        planned = exchanges(df)
        counted = df.groupBy().count()
        began = time.monotonic()
        rows = counted.collect()[0][0]
        seconds = time.monotonic() - began
    out = {"seconds": seconds, "rows": rows, "exchanges": planned, "shuffles_run": 0, "shuffle_bytes": 0, "shuffle_rows": 0, "spill_bytes": 0, "broadcasts": 0}
    seen = set()

    def visit(node):
        name = node.getClass().getSimpleName()
        if name == "AdaptiveSparkPlanExec":
            return visit(node.executedPlan())
        if name.endswith("QueryStageExec"):
            return visit(node.plan())
        if name == "ReusedExchangeExec":
            return None
        if node.id() in seen:
            return None
        seen.add(node.id())
        metrics = node.metrics()
        for key, field in (("shuffleBytesWritten", "shuffle_bytes"), ("shuffleRecordsWritten", "shuffle_rows"), ("spillSize", "spill_bytes")):
            if metrics.contains(key):
                out[field] += int(metrics.apply(key).value())
        out["shuffles_run"] += name == "ShuffleExchangeExec"
        out["broadcasts"] += name == "BroadcastExchangeExec"
        children = node.children()
        for i in range(children.size()):
            visit(children.apply(i))
        return None

    visit(counted._jdf.queryExecution().executedPlan())
    return out


def tidy(option: str) -> str:
    return re.sub(r"\+", "_plus", option.lower())
