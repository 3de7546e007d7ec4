"""Plans on data: equal answers, exchanges, locality, cost, store, studies."""

import pytest

from flatjoin.graph.planner import MSC, OPTIONS, PlannerLimits
from flatjoin.model.query import parse_bgp
from flatjoin.operators import execute
from flatjoin.operators.execute import BgpEngine, compile_plan, evaluate_naive, exchanges, star_join, star_settings
from flatjoin.operators.store import encode_terms, write_triple_store
from flatjoin.plans import baselines
from flatjoin.plans.logical import plans_of
from flatjoin.plans.physical import UnitCosts, choose_plan, group_jobs, is_local_k_hop, is_local_three_way, operator_cost, plan_cost, translate
from flatjoin.operators.khop import is_local, run_k_hop, write_hop_store
from flatjoin.plans.logical import LogicalPlan
from flatjoin.plans.physical import reduced_estimates, reducers
from flatjoin.workloads import bgp, studies, workbench
from flatjoin.workloads.triples import TripleView, estimates_for, stats_for


@pytest.fixture(scope="module")
def view(spark, small):
    return TripleView(spark, small)


@pytest.fixture(scope="module")
def stats(spark, small):
    return stats_for(spark, small)


def leaf(view, query):
    return lambda i, placement: view.leaf(query.patterns[i], placement)


def rows(df):
    return sorted(map(tuple, df.collect()))


@pytest.mark.parametrize("name", ["w03", "w04", "w09"])
def test_every_plan_gives_the_naive_answer(name, view):
    query = bgp.QUERIES[name]
    want = rows(evaluate_naive(query, leaf(view, query)))
    assert want
    for option in ("MSC", "MXC", "MSC+"):
        plans, _ = plans_of(query, OPTIONS[option], PlannerLimits(max_plans=200))
        for plan in plans[:3] + plans[-2:]:
            assert rows(compile_plan(plan, leaf(view, query))) == want, (option, plan.canonical)


@pytest.fixture(scope="module")
def bench(spark, small):
    return workbench.workbench(spark, small)


@pytest.mark.parametrize("name", ["w05", "w12"])
def test_families_give_the_naive_answer(name, view, bench):
    query = bgp.QUERIES[name]
    want = rows(evaluate_naive(query, leaf(view, query)))
    assert want
    for family in workbench.FAMILIES:
        if family in workbench.PLANS:
            assert bench.plan(name, family).root.leaves == frozenset(range(len(query.patterns)))
        assert rows(bench.run(name, family)) == want, family


def test_k_hop_fragments_are_local(bench):
    assert [k for k in bgp.TRAITS if is_local(bgp.QUERIES[k])] == list(bgp.LOCAL_TWO_HOP)


def test_hop_store_holds_a_triple_once_in_a_part(spark):
    triples = spark.createDataFrame([("a", "p", "b"), ("b", "q", "c"), ("c", "r", "d"), ("x", "p", "b")], "s string, p string, o string")
    store = write_hop_store(triples, 2, 2)
    try:
        found = rows(store.table().select("part", "s", "p", "o"))
        assert len(found) == len(set(found)) and {x[1:] for x in found} == set(rows(triples))
        query = parse_bgp("SELECT ?x ?z { ?x p ?y . ?y q ?z }")
        assert rows(run_k_hop(query, store)) == [("a", "c"), ("x", "c")]
    finally:
        store.drop()


def test_flat_plans_need_no_more_exchanges(spark, small):
    flag = "spark.sql.requireAllClusterKeysForCoPartition"
    with star_settings(spark):
        assert spark.conf.get(flag) == "false"
    spark.conf.set(flag, "true")
    table = {(r["query_id"], r["family"]): r for r in studies.job_table(spark, small).collect()}
    for name in bgp.TRAITS:
        flat, bushy, linear = (table[name, f]["exchanges"] for f in ("flat", "bushy", "linear"))
        assert flat <= min(bushy, linear), name
        assert table[name, "flat"]["jobs"] <= table[name, "bushy"]["jobs"] <= table[name, "linear"]["jobs"], name
    assert spark.conf.get(flag) == "true"  # restored


@pytest.mark.parametrize("mode", ["auto", "shuffle", "bucketed", "broadcast"])
def test_modes_agree(mode, bench):
    assert rows(bench.run("w09", "flat", mode)) == rows(bench.run("w09", "sql"))


def test_cheapest_binary_plan_of_all(stats):
    def whole(tree):
        from flatjoin.plans.logical import join_node, match_node

        def visit(t):
            node = match_node(query, t) if isinstance(t, int) else join_node(visit(x) for x in t)
            return baselines.kept(query, node)

        root = visit(tree)
        return LogicalPlan(query, root, root.height)

    for name in ("w05", "w06", "w09"):
        query = bgp.QUERIES[name]
        estimates = estimates_for(query, stats)
        price = lambda p: plan_cost(translate(p), estimates)
        assert price(baselines.best_bushy(query, estimates)) == pytest.approx(min(price(whole(t)) for t in baselines.bushy_trees(query)))
        assert price(baselines.best_linear(query, estimates)) == pytest.approx(min(price(whole(t)) for t in baselines.linear_trees(query)))


def test_estimates_do_not_depend_on_the_shape(stats):
    query = bgp.QUERIES["w12"]
    estimates = estimates_for(query, stats)
    found = {round(estimates.rows(p.root), 6) for p in plans_of(query, MSC)[0]}
    assert len(found) == 1
    few = reducers(query, estimates, 1 << 20)
    assert few and all(len(query.variable_sets[j]) == 1 for js in few.values() for j in js)
    small = reduced_estimates(query, estimates, few)
    assert all(small.patterns[i].rows < estimates.patterns[i].rows for i in few)
    assert not reducers(query, estimates, 0)  # beyond the limit nothing is sent


def test_measured_rows(bench):
    plan = bench.plan("w05", "flat")
    exact = bench.measure_rows(plan)
    assert set(exact) == set(plan.root.joins) and all(n >= 0 for n in exact.values())


def test_worked_query_against_sql(spark, small, duck):
    got = rows(studies.run_family(spark, small, "w00", "flat"))
    assert got == sorted(duck.execute(f"SELECT a, i FROM ({bgp.SQL['w00']})").fetchall())


def test_star_needs_one_exchange_for_each_input(spark):
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        def make(extra):
            return spark.range(100).selectExpr("id % 7 as a", "id % 3 as b", f"id as {extra}")

        out = star_join([make("x"), make("y"), make("z")], ["a"], "shuffle")
        assert exchanges(out) == 3
        assert out.count() == make("x").join(make("y"), ["a", "b"]).join(make("z"), ["a", "b"]).count()
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")


def test_local_first_level_joins_move_nothing(spark, view, stats):
    query = bgp.QUERIES["w03"]
    store = write_triple_store(view.triples(("basedIn", "operatesIn", "inRegion")), buckets=4)
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        plan = workbench.family_plan("flat", query, estimates_for(query, stats))
        df = compile_plan(plan, lambda i, p: store.leaf(query.patterns[i], p), "bucketed")
        assert exchanges(df) == 1  # the final distinct only
        assert rows(df) == rows(evaluate_naive(query, leaf(view, query)))
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
        store.drop()


def test_type_split_reads_one_class(spark, view):
    store = write_triple_store(view.triples(("type", "inRegion")), buckets=2)
    try:
        pattern = parse_bgp("SELECT ?x { ?x type Nation }").patterns[0]
        assert store.files_for(pattern, "p").endswith("type_obj_bucket = 'Nation'")
        assert store.leaf(pattern, "p").count() == 25
    finally:
        store.drop()


def test_locality():
    assert [k for k in bgp.TRAITS if is_local_three_way(bgp.QUERIES[k])] == list(bgp.LOCAL_THREE_WAY)
    assert [k for k in bgp.TRAITS if is_local_k_hop(bgp.QUERIES[k])] == list(bgp.LOCAL_TWO_HOP)


def test_jobs_and_cost(stats):
    query = bgp.QUERIES["w12"]
    estimates = estimates_for(query, stats)
    flat = choose_plan(plans_of(query, MSC)[0], estimates, "height_then_cost")
    linear = baselines.best_linear(query, estimates)
    assert group_jobs(translate(flat)).label == "1" and group_jobs(translate(linear)).jobs > 1
    assert group_jobs(translate(workbench.family_plan("flat", bgp.QUERIES["w03"], estimates_for(bgp.QUERIES["w03"], stats)))).label == "M"
    physical = translate(flat)
    parts = [sum(operator_cost(n, estimates, UnitCosts()).values()) for n in physical.nodes]
    assert plan_cost(physical, estimates) == pytest.approx(sum(parts)) and min(parts) >= 0
    # Dearer shuffles never make a plan cheaper.
    assert plan_cost(physical, estimates, UnitCosts(shuffle=9)) > plan_cost(physical, estimates)


def test_binary_tree_counts():
    want = {"w01": (1, 1), "w03": (3, 3), "w04": (8, 7), "w05": (25, 18), "w09": (312, 168), "w11": (3865, 1420)}
    for name, (bushy, linear) in want.items():
        query = bgp.QUERIES[name]
        assert sum(1 for _ in baselines.bushy_trees(query)) == bushy
        assert sum(1 for _ in baselines.linear_trees(query)) == linear


def test_engine_front_end(spark, view, stats):
    engine = BgpEngine(spark, lambda q: leaf(view, q), lambda q: estimates_for(q, stats))
    text = "SELECT ?x ?r { ?x type MidBal . ?x operatesIn N3 . ?r type Region }"
    assert rows(engine.sql_bgp(text)) == sorted((x, f"R{r}") for (x,) in rows(engine.sql_bgp(bgp.TEXTS["w02"])) for r in range(5))
    explained = engine.explain_bgp(bgp.TEXTS["w05"])
    assert "option MSC" in explained and "jobs" in explained and "Join" in explained


def test_variable_property(spark, small):
    view = TripleView(spark, small)
    view.triples = lambda properties=("inRegion", "name"): TripleView.triples(view, properties)
    query = parse_bgp("SELECT ?p ?o { N3 ?p ?o }")
    assert [r[0] for r in rows(evaluate_naive(query, leaf(view, query)))] == ["inRegion", "type"]


def test_encoded_terms_round_trip(spark, view):
    triples = view.triples(("inRegion", "name"))
    terms, ids = encode_terms(triples)
    names = {r["id"]: r["term"] for r in terms.collect()}
    assert len(set(names.values())) == len(names)
    assert sorted(tuple(names[x] for x in r) for r in ids.collect()) == sorted((r["s"], r["p"], r["o"]) for r in triples.collect())


def test_plan_study(spark):
    queries = [("chain", bgp.generate_query("chain", n)) for n in range(1, 7)] + [("star", bgp.generate_query("star", n)) for n in range(1, 5)]
    study = studies.plan_study(spark, queries, ["MSC", "MXC+"])
    got = {(r["option"], r["shape"]): r for r in studies.study_summary(study).collect()}
    assert got["MSC", "chain"]["avg_plans"] == pytest.approx((1 + 1 + 3 + 1 + 15 + 3) / 6)
    assert got["MSC", "chain"]["optimality_ratio"] == got["MSC", "star"]["optimality_ratio"] == 1.0
    assert got["MXC+", "chain"]["optimality_ratio"] == pytest.approx(3 / 6) and got["MXC+", "chain"]["uniqueness_ratio"] == 1.0
    assert not got["MSC", "chain"]["truncated"]


def test_a_query_writes_its_own_properties_alone(spark, small, view):
    own = workbench.Workbench(spark, small)
    try:
        got = rows(own.run("w03", "flat"))
        assert got == rows(evaluate_naive(bgp.QUERIES["w03"], leaf(view, bgp.QUERIES["w03"])))
        assert {p for p, _ in own.store._written} == {"basedIn", "operatesIn", "inRegion"}
        assert rows(own.run("w07", "k_hop")) == rows(evaluate_naive(bgp.QUERIES["w07"], leaf(view, bgp.QUERIES["w07"])))
        assert {p for p, _ in own.store._written} == {"basedIn", "operatesIn", "inRegion", "type"}
    finally:
        own.store.drop()


def test_no_distinct_where_the_answer_fixes_the_rest(spark, bench):
    def distincts(df):
        return df._jdf.queryExecution().optimizedPlan().toString().count("Aggregate")

    for family in ("flat", "bushy", "linear"):
        for name in ("w01", "w03"):
            df = bench.run(name, family)
            assert distincts(df) == 0 and df.count() == df.distinct().count(), (name, family)
    # Without single values the answer must still be a set.
    query = parse_bgp("SELECT ?x ?z { ?x p ?y . ?z q ?y }")
    pairs = spark.createDataFrame([("a", "p", "b"), ("a", "p", "c"), ("d", "q", "b"), ("d", "q", "c"), ("e", "q", "c")], "s string, p string, o string")
    from flatjoin.operators.store import PropertyStore

    store = PropertyStore(spark, lambda p: pairs.where(f"p = '{p}'").select("s", "o"), ("p", "q"), 2)
    try:
        plan = plans_of(query, MSC)[0][0]
        single = lambda i: store.single_valued(query.patterns[i].p.value)
        df = compile_plan(plan, lambda i, place: store.leaf(query.patterns[i], place), sets=True, single=single)
        assert rows(df) == [("a", "d"), ("a", "e")]
    finally:
        store.drop()


def test_k_hop_makes_no_answer_distinct_that_fixes_the_rest(spark):
    """W01's shape: the subject fixes what is not asked for, and its few objects have many subjects."""
    from flatjoin.operators.khop import PropertyHops
    from flatjoin.operators.store import PropertyStore

    edges = {"p": [(f"a{i}", f"d{i % 2}") for i in range(40)], "q": [(f"b{i}", f"d{i % 2}") for i in range(64)]}
    query = parse_bgp("SELECT ?x ?z { ?x p ?y . ?z q ?y }")
    for more in (0, 1):  # 1: a0 and b0 have two objects each, so their answer repeats and is made distinct
        made = {k: [*pairs, *[(pairs[0][0], "d1")] * more] for k, pairs in edges.items()}
        own = workbench.Workbench.__new__(workbench.Workbench)
        own.spark, own._stats, own.buckets = spark, {}, 2
        own.store = PropertyStore(spark, lambda p, made=made: spark.createDataFrame(made[p], "s string, o string"), ("p", "q"), 2)
        try:
            hops = PropertyHops(own.store, 2)
            single = lambda i, own=own: own.store.single_valued(query.patterns[i].p.value)
            df = run_k_hop(query, hops, None, single, lambda i, shared, own=own: own.hop_hub(query, i, shared))
            want = {(x, z) for x, y in made["p"] for z, o in made["q"] if o == y}
            assert rows(df) == sorted(want) and df.count() == len(want)
            plan = df._jdf.queryExecution().optimizedPlan().toString()
            assert plan.count("Aggregate") == more + 1  # one makes lists
            assert plan.count("Repartition") == 1  # 32 rows for each object: dealt by rows, not by two keys
            assert not own.hop_hub(query, 1, ["z"])
        finally:
            own.store.drop()


def test_hub_answers_follow_each_other_by_lists(spark, small, view, monkeypatch, tmp_path):
    """The side that a hub join deals goes in lists, so that the other side's values are runs in what is written."""
    monkeypatch.setattr(execute, "HUB_ROWS", 1000)
    monkeypatch.setattr(execute, "LISTED_ROWS", 400)
    bench = workbench.Workbench(spark, small)
    try:
        query = bgp.QUERIES["w01"]
        bench.run("w01", "flat").write.parquet(str(tmp_path / "out"))
        want = rows(evaluate_naive(query, leaf(view, query)))
        files = [spark.read.parquet(str(p)).coalesce(1).select("s").collect() for p in sorted((tmp_path / "out").glob("*.parquet"))]
        runs = sum(sum(a != b for a, b in zip(f, f[1:])) + 1 for f in files)
        assert rows(spark.read.parquet(str(tmp_path / "out"))) == want
        assert runs < len(want) / 3, (runs, len(want))
    finally:
        bench.store.drop()


def test_hop_fragments_drop_what_nobody_asks_for(spark):
    edges = [(f"w{i}", "r", "x") for i in range(50)] + [("x", "t", f"y{i}") for i in range(50)] + [("x", "u", "z")]
    triples = spark.createDataFrame(edges, "s string, p string, o string")
    store = write_hop_store(triples, 2, 2)
    try:
        query = parse_bgp("SELECT ?x ?y { ?w r ?x . ?x t ?y . ?x u ?z }")
        df = run_k_hop(query, store)
        assert rows(df) == sorted(("x", f"y{i}") for i in range(50))
        # 50 subjects of one object are one row of their part before the 50 objects are joined.
        assert df._jdf.queryExecution().optimizedPlan().toString().count("Aggregate") >= 2
    finally:
        store.drop()


def test_hops_by_property_move_no_triple(spark):
    """Home triples and reached ones go to their parts as they are read; fragments exchange nothing."""
    from flatjoin.operators.execute import exchanges
    from flatjoin.operators.khop import PART, PropertyHops, fragments, run_fragment
    from flatjoin.operators.store import PropertyStore

    edges = {
        "r": [(f"w{i}", f"x{i % 5}") for i in range(40)] + [("w1", "x1")],
        "t": [(f"x{i}", f"y{j}") for i in range(7) for j in range(3)],
        "k": [(f"w{i}", f"c{i % 2}") for i in range(40)],
    }
    store = PropertyStore(spark, lambda p: spark.createDataFrame(edges[p], "s string, o string"), ("r", "t", "k"), 2)
    hops = PropertyHops(store, 2)
    try:
        query = parse_bgp("SELECT ?w ?x ?y { ?w k c1 . ?w r ?x . ?x t ?y }")
        want = sorted((f"w{i}", f"x{i % 5}", f"y{j}") for i in range(1, 40, 2) for j in range(3))
        few = {0: spark.createDataFrame([(f"w{i}",) for i in range(1, 40, 2)], "w string")}
        for by in (None, few):
            df = run_k_hop(query, hops, by)
            got = [tuple(r) for r in df.collect()]
            assert sorted(got) == want
            # All variables are asked for: nothing is made distinct, and nothing is there twice.
            assert "Aggregate" not in df._jdf.queryExecution().optimizedPlan().toString()
        held = [tuple(r) for r in hops.scan("t", "r", True).collect()]
        assert len(held) == len(set(held)) and {x[1] for x in held} == {f"x{i}" for i in range(5)}
        home_k = hops.scan("k", None, True)
        assert rows(home_k.select("s", "o")) == sorted(edges["k"])
        with star_settings(spark):
            before = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
            spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
            try:
                (fragment,) = fragments(query)
                df = run_fragment(query, fragment, hops)
                assert exchanges(df) == 0 and PART not in df.columns
            finally:
                spark.conf.set("spark.sql.autoBroadcastJoinThreshold", before)
    finally:
        hops.drop()
        store.drop()


def test_filters_are_patterns_that_others_cover():
    from flatjoin.operators.khop import filters

    query = parse_bgp("SELECT ?x ?y { ?x type A . ?y type B . ?x p ?y . ?v type C . ?x q N . N r ?z }")
    # ?v is in no wider pattern, and ?x q N leads to the patterns of N.
    assert filters(query, lambda i: 1, 10) == [0, 1]
    assert filters(query, lambda i: 100 * i, 10) == [0]


def test_few_frequent_values_are_dealt_by_rows(spark, view, monkeypatch):
    from flatjoin.operators import execute

    monkeypatch.setattr(execute, "HUB_ROWS", 1)
    monkeypatch.setattr(execute, "HUB_GROWTH", 0)
    query = bgp.QUERIES["w03"]
    estimates = estimates_for(query, stats_for(spark, view.sf_dir))
    plan = workbench.family_plan("flat", query, estimates)
    asked = []
    plain = execute.spread_hubs
    monkeypatch.setattr(execute, "spread_hubs", lambda *a: asked.append(a) or plain(*a))
    assert rows(compile_plan(plan, leaf(view, query), estimates=estimates)) == rows(evaluate_naive(query, leaf(view, query)))
    assert asked
    # Co-located copies would leave the answers of a frequent value to one task as well.
    asked.clear()
    placed = lambda i, place: view.leaf(query.patterns[i], place)
    assert rows(compile_plan(plan, placed, "bucketed", estimates=estimates)) == rows(evaluate_naive(query, leaf(view, query)))
    assert asked
    big, few = spark.range(100).selectExpr("id % 2 as d", "id as p"), spark.range(4).selectExpr("id % 2 as d", "id as s")
    dealt = plain([few, big], [4.0, 100.0], [2, 2], 3)
    assert dealt[1].rdd.getNumPartitions() == 3 and sorted(dealt[0].join(dealt[1], "d").collect()) == sorted(few.join(big, "d").collect())
    assert plain([few, big], [1e6, 1e7], [2, 2], 3) == [few, big]  # too large to be sent


def test_each_part_has_a_bucket_of_its_own(spark):
    """Parts numbered from 0 shared buckets: 0 to 7 are in 5 of 8, three of them in one task."""
    from pyspark.sql import functions as F

    from flatjoin.operators.khop import part_numbers

    assert {r[0] for r in spark.range(8).select(F.pmod(F.hash(F.col("id").cast("int")), F.lit(8))).distinct().collect()} != set(range(8))
    for n in (1, 3, 8):
        numbers = spark.createDataFrame([(k,) for k in part_numbers(spark, n)], "k int")
        assert [r[0] for r in numbers.select(F.pmod(F.hash("k"), F.lit(n))).collect()] == list(range(n))


def test_reached_lists_keep_every_object(spark, monkeypatch):
    """Reached triples are kept as lists: with any text in them, and cut where a subject has many."""
    from flatjoin.operators import khop
    from flatjoin.operators.store import PropertyStore

    monkeypatch.setattr(khop, "LIST_ROWS", 7)
    odd = ["", "\\", "\n", "\\n", "\\b", "\\\n", "a\n\n", "\\\\n\\b", "a b", "ü\r\n"]
    edges = {"r": [(f"w{i}", f"x{i % 3}") for i in range(30)], "t": [(f"x{i}", o) for i in range(4) for o in [*odd, *(f"y{j}" for j in range(40))]]}
    # Rows that repeat are one triple in every copy.
    store = PropertyStore(spark, lambda p: spark.createDataFrame(edges[p] * 2, "s string, o string"), ("r", "t"), 4)
    hops = khop.PropertyHops(store, 4)
    try:
        assert rows(spark.table(store.name("t")).select("s", "o")) == sorted(edges["t"])
        assert rows(spark.table(store.name("r", "o")).select("s", "o")) == sorted(edges["r"])
        query = parse_bgp("SELECT ?w ?x ?y { ?w r ?x . ?x t ?y }")
        want = sorted((w, x, y) for w, x in edges["r"] for s, y in edges["t"] if s == x)
        assert rows(khop.run_k_hop(query, hops)) == want
        assert spark.table(hops._written["t", "r"]).groupBy("part", "s").count().where("count > 1").count()
        few = spark.createDataFrame([("\n",), ("y3",)], "y string")
        assert rows(khop.among(khop.run_k_hop(query, hops), few, "y").select("w", "x", "y")) == [r for r in want if r[2] in ("\n", "y3")]
    finally:
        hops.drop()
        store.drop()


def test_regions_are_looked_up_before_rows_are_moved(spark, small):
    """Customers and regions are made distinct, not the customer-supplier pairs before them."""
    df = TripleView(spark, small).property("shippedFrom")
    assert df._jdf.queryExecution().optimizedPlan().toString().count("Aggregate") == 1
    assert df.count() == df.distinct().count() > 0
