"""Planner functions for SQL: canonical plans (pandas UDF) and plan tables (UDTF)."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql import functions as F


def canonical_plan_udf():
    """text -> canonical form of the flattest plan of the default option; null for bad text."""

    @F.pandas_udf("string")
    def canonical_plan(texts):
        from flatjoin.graph.planner import PlannerLimits
        from flatjoin.model.query import parse_bgp
        from flatjoin.plans.logical import safe_plans

        def one(text):
            try:
                plans, _ = safe_plans(parse_bgp(text), PlannerLimits(max_plans=2000, max_seconds=5))
            except (ValueError, TypeError):
                return None
            return min((p.height, p.canonical) for p in plans)[1]

        return texts.map(one)

    return canonical_plan


def bgp_plans_udtf():
    """(text, option) -> a row for each plan: number, steps, height, canonical form, cost, and whether
    the search was cut. Without statistics every pattern counts a thousand rows of as many values."""

    @F.udtf(returnType="plan_id int, steps int, height int, canon string, cost double, truncated boolean")
    class BgpPlans:
        def eval(self, text: str, option: str):
            from flatjoin.graph.planner import OPTIONS, PlannerLimits
            from flatjoin.model.query import parse_bgp
            from flatjoin.plans.logical import plans_of
            from flatjoin.plans.physical import Estimates, PatternStats, plan_cost, translate

            query = parse_bgp(text)
            plans, found = plans_of(query, OPTIONS[option], PlannerLimits(max_plans=100_000, max_seconds=100))
            plain = Estimates({i: PatternStats(1000.0, 1000.0, dict.fromkeys(vs, 1000.0)) for i, vs in enumerate(query.variable_sets)})
            for k, p in enumerate(plans):
                yield k, p.steps, p.height, p.canonical, float(plan_cost(translate(p), plain)), found.truncated

    return BgpPlans


def explain_udtf():
    """(text, option) -> rows (part, value): the option's search, chosen plan, jobs."""

    @F.udtf(returnType="part string, value string")
    class ExplainBgp:
        def eval(self, text: str, option: str):
            from flatjoin.graph.planner import OPTIONS, PlannerLimits
            from flatjoin.model.query import parse_bgp
            from flatjoin.plans.logical import plans_of
            from flatjoin.plans.physical import group_jobs, translate

            plans, found = plans_of(parse_bgp(text), OPTIONS[option], PlannerLimits(max_plans=2000, max_seconds=5))
            best = min(plans, key=lambda p: (p.height, p.canonical))
            jobs = group_jobs(translate(best))
            yield "option", found.option.name
            yield "fallback", str(found.fallback).lower()
            yield "truncated", str(found.truncated).lower()
            yield "plans", str(len(plans))
            yield "steps", str(best.steps)
            yield "height", str(best.height)
            yield "jobs", jobs.label
            yield "tasks", str(jobs.tasks)
            yield "logical", best.canonical
            yield "operators", ",".join(n.kind for n in translate(best).nodes)

    return ExplainBgp


def covers_udtf():
    """(text, option) -> rows (cover_id, size, mask, variables): the first step's decompositions."""

    @F.udtf(returnType="cover_id int, size int, mask bigint, variables string")
    class CliqueCovers:
        def eval(self, text: str, option: str):
            from flatjoin.graph.planner import OPTIONS, build_variable_graph, decompose
            from flatjoin.model.query import parse_bgp

            for k, d in enumerate(decompose(build_variable_graph(parse_bgp(text)), OPTIONS[option])):
                for c in d:
                    yield k, len(d), c.mask, ",".join(sorted(c.variables))

    return CliqueCovers


def register(spark: SparkSession) -> None:
    spark.udf.register("canonical_plan", canonical_plan_udf())
    spark.udtf.register("bgp_plans", bgp_plans_udtf())
    spark.udtf.register("explain_bgp", explain_udtf())
    spark.udtf.register("clique_cover_table", covers_udtf())
