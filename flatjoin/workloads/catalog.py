"""Registry of the engine's own queries and their independent SQL."""

from __future__ import annotations

from functools import partial

from pyspark.sql import functions as F

from flatjoin.graph.planner import OPTIONS, PlannerLimits

from . import bgp, studies, surface
from .triples import CORE, TripleView, collect_stats
from .workbench import tidy

_TRIPLES = " UNION ".join(
    [
        "SELECT 'R' || r_regionkey AS s, 'type' AS p, 'Region' AS o, 'iri' AS o_kind FROM region",
        "SELECT 'N' || n_nationkey, 'type', 'Nation', 'iri' FROM nation",
        "SELECT 'C' || c_custkey, 'type', 'Customer', 'iri' FROM customer",
        "SELECT 'C' || c_custkey, 'type', 'Seg_' || c_mktsegment, 'iri' FROM customer",
        "SELECT 'S' || s_suppkey, 'type', 'Supplier', 'iri' FROM supplier",
        "SELECT 'S' || s_suppkey, 'type', CASE WHEN s_acctbal < 0 THEN 'LowBal' WHEN s_acctbal < 5000 THEN 'MidBal' ELSE 'HighBal' END, 'iri' FROM supplier",
        "SELECT 'P' || p_partkey, 'type', 'Part', 'iri' FROM part",
        "SELECT 'P' || p_partkey, 'type', 'Type_' || p_type, 'iri' FROM part",
        "SELECT 'R' || r_regionkey, 'name', r_name, 'lit' FROM region",
        "SELECT 'N' || n_nationkey, 'inRegion', 'R' || n_regionkey, 'iri' FROM nation",
        "SELECT 'S' || s_suppkey, 'operatesIn', 'N' || s_nationkey, 'iri' FROM supplier",
        "SELECT 'C' || c_custkey, 'basedIn', 'N' || c_nationkey, 'iri' FROM customer",
        "SELECT 'C' || c_custkey, 'contact', c_name, 'lit' FROM customer",
        "SELECT 'S' || s_suppkey, 'contact', s_name, 'lit' FROM supplier",
        "SELECT 'S' || l_suppkey, 'supplies', 'P' || l_partkey, 'iri' FROM lineitem",
        "SELECT 'C' || o_custkey, 'bought', 'P' || l_partkey, 'iri' FROM orders JOIN lineitem ON l_orderkey = o_orderkey",
        "SELECT 'C' || o_custkey, 'servedBy', 'S' || l_suppkey, 'iri' FROM orders JOIN lineitem ON l_orderkey = o_orderkey",
        "SELECT 'C' || o_custkey, 'shippedFrom', 'R' || n_regionkey, 'iri' FROM orders JOIN lineitem ON l_orderkey = o_orderkey "
        "JOIN supplier ON s_suppkey = l_suppkey JOIN nation ON n_nationkey = s_nationkey",
    ]
)


#: Families that every workload query runs under, beside its flat plan; shapes that two large ones do.
EACH = ("bushy", "linear", "k_hop", "indexed", "fragments", "sql")
LARGE = ("first_level", "left_deep", "greedy", "chain_star_dp")
#: The registered study cuts a search after a second, not a hundred (``studies.STUDY_LIMITS``): what was cut is counted.
STUDY_CUT = PlannerLimits(max_plans=3000, max_seconds=1.0)


def _histogram(spark, sf_dir):
    return TripleView(spark, sf_dir).triples().groupBy("p").agg(F.count("*").alias("n"), F.count_distinct("s").alias("subjects"), F.count_distinct("o").alias("objects"))


def _stats(spark, sf_dir):
    """Exact triples by property and class; the planner's distinct counts are sketches."""
    found = collect_stats(TripleView(spark, sf_dir).triples())
    return spark.createDataFrame([(p, n) for p, (n, _, _) in found.items()], "p string, n_triples bigint")


def _study(spark, sf_dir):
    study = studies.plan_study(spark, bgp.synthetic_queries(), limits=STUDY_CUT, sf_dir=sf_dir)
    return studies.against_published(spark, studies.study_summary(study))


def queries() -> dict:
    def family(name, family, mode="auto"):
        return partial(studies.run_family, name=name, family=family, mode=mode)

    found = {f"bgp_{k}": family(k, "flat") for k in bgp.QUERIES}
    found |= {f"bgp_{k}_{f}": family(k, f) for k in bgp.TRAITS for f in EACH}
    found |= {f"bgp_{k}_{f}": family(k, f) for k in ("w12", "w14") for f in LARGE}
    found |= {f"bgp_w09_{tidy(o)}": partial(studies.run_option, name="w09", option=o) for o in OPTIONS}
    found |= {f"bgp_w03_{tidy(o)}": partial(studies.run_option, name="w03", option=o) for o in ("MXC+", "XC+")}
    found |= {f"bgp_{k}_{m}": family(k, "flat", m) for k in ("w03", "w12") for m in ("shuffle", "broadcast", "bucketed")}
    found |= {
        "triples_core": lambda spark, sf_dir: TripleView(spark, sf_dir).triples(CORE),
        "triples_stats": _stats,
        "predicate_histogram": _histogram,
        "clique_table": studies.clique_table,
        "plan_counts_chain": studies.chain_counts,
        "plan_counts_workload": studies.workload_counts,
        "plan_counts_micro": studies.micro_plans,
        "plan_space_study": _study,
        "bounds_table": studies.bounds_table,
        "option_lattice": lambda spark, sf_dir: studies.lattice_table(spark),
        "option_comparison": studies.comparison_table,
        "option_report": studies.option_report,
        "query_traits": studies.traits_table,
        "local_three_way": lambda spark, sf_dir: studies.locality_table(spark, "three_way"),
        "local_two_hop": lambda spark, sf_dir: studies.locality_table(spark, "two_hop"),
        "job_counts": studies.job_table,
        "estimate_errors": studies.estimate_errors,
    }
    found |= {f"cover_counts_{tidy(o)}": (lambda spark, sf_dir, o=o: studies.cover_counts(spark, o)) for o in OPTIONS}
    return found | {k: f for k, (f, _) in surface.registered(_TRIPLES).items()}


def oracle_sql() -> dict[str, str]:
    out = {f"bgp_{k}": bgp.SQL[k] for k in bgp.QUERIES}
    for name in queries():
        if name.startswith("bgp_w") and name not in out:
            out[name] = bgp.SQL[name.split("_")[1]]
        if name.startswith("cover_counts_"):
            out[name] = studies.cover_counts_sql(name.removeprefix("cover_counts_").upper().replace("_PLUS", "+"))
    out |= {
        "triples_core": _TRIPLES,
        "triples_stats": f"SELECT p, count(*) AS n_triples FROM ({_TRIPLES}) GROUP BY p UNION ALL SELECT 'type/' || o, count(*) FROM ({_TRIPLES}) WHERE p = 'type' GROUP BY o",
        "predicate_histogram": f"SELECT p, count(*) AS n, count(DISTINCT s) AS subjects, count(DISTINCT o) AS objects FROM ({_TRIPLES}) GROUP BY p",
        "clique_table": studies.clique_sql(),
        "plan_counts_chain": studies.chain_counts_sql(),
        "plan_counts_workload": studies.workload_counts_sql(),
        "bounds_table": studies.bounds_sql(),
        "option_lattice": studies.lattice_sql(),
        "option_comparison": studies.comparison_sql(),
        "query_traits": studies.traits_sql(_TRIPLES),
        "local_three_way": studies.locality_sql("three_way"),
        "local_two_hop": studies.locality_sql("two_hop"),
    }
    return out | {k: sql for k, (_, sql) in surface.registered(_TRIPLES).items() if sql}
