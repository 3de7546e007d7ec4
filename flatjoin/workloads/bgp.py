"""The experiment queries on the triple view, and synthetic queries by shape."""

from __future__ import annotations

import random

from flatjoin.model.query import BgpQuery, parse_bgp, shape_query

TEXTS = {
    "w00": """SELECT ?a ?i { ?a contact ?b . ?a type ?c . ?a basedIn ?d . ?d type ?e . ?l operatesIn ?d . ?d inRegion ?f .
              ?g inRegion ?f . ?g type ?h . ?i operatesIn ?g . ?i type ?j . S1 type ?j }""",
    "w01": "SELECT ?p ?s { ?p basedIn ?d . ?s operatesIn ?d }",
    "w02": "SELECT ?x { ?x type MidBal . ?x operatesIn N3 }",
    "w03": "SELECT ?p ?s { ?p basedIn ?d . ?s operatesIn ?d . ?d inRegion R0 }",
    "w04": "SELECT ?x ?y { ?x type MidBal . ?y type Nation . ?x operatesIn ?y . ?y inRegion R0 }",
    "w05": "SELECT ?x ?y ?z { ?x type Seg_BUILDING . ?y type HighBal . ?z type Type_PROMO . ?x bought ?z . ?y supplies ?z }",
    "w06": "SELECT ?x ?y ?z { ?x type Seg_BUILDING . ?y type HighBal . ?z type Type_PROMO . ?x servedBy ?y . ?y supplies ?z }",
    "w07": "SELECT ?x ?y ?z { ?x type Seg_MACHINERY . ?z inRegion ?y . ?x basedIn ?z . ?z type Nation . ?y type Region }",
    "w08": "SELECT ?x ?y ?z { ?x type Seg_MACHINERY . ?x shippedFrom ?y . ?z inRegion ?y . ?z type Nation . ?y type Region }",
    "w09": "SELECT ?x ?y ?z { ?x type Seg_MACHINERY . ?x shippedFrom ?y . ?z inRegion ?y . ?x basedIn ?z . ?z type Nation . ?y type Region }",
    "w10": "SELECT ?x ?y ?z { ?x type Seg_BUILDING . ?y type HighBal . ?z type Type_PROMO . ?x servedBy ?y . ?x bought ?z . ?y supplies ?z }",
    "w11": """SELECT ?x ?y ?e { ?x type Seg_BUILDING . ?x bought ?y . ?x basedIn ?z . ?x servedBy ?w . ?w type HighBal . ?w contact ?e .
              ?z inRegion ?u . ?u name "ASIA" }""",
    "w12": """SELECT ?x ?y ?z { ?x type HighBal . ?x supplies ?y . ?y type Type_PROMO . ?x operatesIn ?z . ?w servedBy ?x . ?w type Seg_MACHINERY .
              ?w contact ?e . ?z type Nation . ?z inRegion ?u }""",
    "w13": """SELECT ?x ?y ?z { ?x type HighBal . ?x supplies ?y . ?y type Type_PROMO . ?x operatesIn ?z . ?w servedBy ?x . ?w type Seg_MACHINERY .
              ?w contact ?e . ?z type Nation . ?z inRegion R0 }""",
    "w14": """SELECT ?x ?y ?z { ?x type HighBal . ?x supplies ?y . ?y type Type_PROMO . ?x operatesIn ?z . ?w servedBy ?x . ?w type Seg_MACHINERY .
              ?w contact ?e . ?z type Nation . ?z inRegion ?u . ?u name "ASIA" }""",
}
QUERIES: dict[str, BgpQuery] = {k: parse_bgp(v, name=k) for k, v in TEXTS.items()}

# The same answers from the tables, without the triple view.
_CS = "customer JOIN orders ON o_custkey = c_custkey JOIN lineitem ON l_orderkey = o_orderkey"
_SEG = "c_mktsegment = 'BUILDING'"
_MACH = "c_mktsegment = 'MACHINERY'"
_C, _S, _P, _N, _R = ("'C' || c_custkey", "'S' || s_suppkey", "'P' || p_partkey", "'N' || n_nationkey", "'R' || n_regionkey")
_W12 = (
    f"SELECT DISTINCT {_S} AS x, {_P} AS y, {_N} AS z FROM supplier JOIN nation ON n_nationkey = s_nationkey "
    "JOIN (SELECT DISTINCT l_suppkey AS sk, l_partkey AS pk FROM lineitem) sp ON sk = s_suppkey JOIN part ON p_partkey = pk "
    f"WHERE s_acctbal >= 5000 AND p_type = 'PROMO' AND s_suppkey IN (SELECT l_suppkey FROM {_CS} WHERE {_MACH} AND c_name IS NOT NULL)"
)
SQL = {
    "w00": f"SELECT DISTINCT {_C} AS a, 'S' || s.s_suppkey AS i FROM customer JOIN nation cn ON cn.n_nationkey = c_nationkey "
    "JOIN nation sn ON sn.n_regionkey = cn.n_regionkey JOIN supplier s ON s.s_nationkey = sn.n_nationkey "
    "WHERE c_name IS NOT NULL AND EXISTS (SELECT 1 FROM supplier l WHERE l.s_nationkey = cn.n_nationkey) AND EXISTS (SELECT 1 FROM supplier WHERE s_suppkey = 1)",
    "w01": f"SELECT DISTINCT {_C} AS p, {_S} AS s FROM customer JOIN supplier ON c_nationkey = s_nationkey",
    "w02": f"SELECT DISTINCT {_S} AS x FROM supplier WHERE s_acctbal >= 0 AND s_acctbal < 5000 AND s_nationkey = 3",
    "w03": f"SELECT DISTINCT {_C} AS p, {_S} AS s FROM customer JOIN supplier ON c_nationkey = s_nationkey JOIN nation ON n_nationkey = c_nationkey WHERE n_regionkey = 0",
    "w04": f"SELECT DISTINCT {_S} AS x, {_N} AS y FROM supplier JOIN nation ON n_nationkey = s_nationkey WHERE s_acctbal >= 0 AND s_acctbal < 5000 AND n_regionkey = 0",
    "w05": f"SELECT DISTINCT 'C' || ck AS x, 'S' || sk AS y, 'P' || p_partkey AS z FROM (SELECT DISTINCT c_custkey AS ck, l_partkey AS pk FROM {_CS} WHERE {_SEG}) b "
    "JOIN part ON p_partkey = b.pk JOIN (SELECT DISTINCT l_partkey AS pk2, l_suppkey AS sk FROM lineitem) s ON s.pk2 = p_partkey JOIN supplier ON s_suppkey = sk "
    "WHERE p_type = 'PROMO' AND s_acctbal >= 5000",
    "w06": f"SELECT DISTINCT 'C' || ck AS x, 'S' || sk AS y, 'P' || p_partkey AS z FROM (SELECT DISTINCT c_custkey AS ck, l_suppkey AS sk FROM {_CS} WHERE {_SEG}) b "
    "JOIN supplier ON s_suppkey = sk JOIN (SELECT DISTINCT l_partkey AS pk, l_suppkey AS sk2 FROM lineitem) s ON s.sk2 = s_suppkey JOIN part ON p_partkey = pk "
    "WHERE p_type = 'PROMO' AND s_acctbal >= 5000",
    "w07": f"SELECT DISTINCT {_C} AS x, {_R} AS y, {_N} AS z FROM customer JOIN nation ON n_nationkey = c_nationkey JOIN region ON r_regionkey = n_regionkey WHERE {_MACH}",
    "w08": f"SELECT DISTINCT 'C' || ck AS x, 'R' || rk AS y, {_N} AS z FROM (SELECT DISTINCT c_custkey AS ck, n_regionkey AS rk FROM {_CS} "
    f"JOIN supplier ON s_suppkey = l_suppkey JOIN nation ON n_nationkey = s_nationkey WHERE {_MACH}) f JOIN nation ON n_regionkey = rk",
    "w09": f"SELECT DISTINCT 'C' || ck AS x, 'R' || rk AS y, {_N} AS z FROM (SELECT DISTINCT c_custkey AS ck, c_nationkey AS nk, n_regionkey AS rk FROM {_CS} "
    f"JOIN supplier ON s_suppkey = l_suppkey JOIN nation ON n_nationkey = s_nationkey WHERE {_MACH}) f JOIN nation ON n_nationkey = nk AND n_regionkey = rk",
    "w10": f"SELECT DISTINCT 'C' || b.ck AS x, 'S' || s_suppkey AS y, 'P' || p_partkey AS z FROM (SELECT DISTINCT c_custkey AS ck, l_partkey AS pk FROM {_CS} WHERE {_SEG}) b "
    "JOIN part ON p_partkey = b.pk JOIN (SELECT DISTINCT l_partkey AS pk2, l_suppkey AS sk FROM lineitem) s ON s.pk2 = p_partkey JOIN supplier ON s_suppkey = sk "
    f"JOIN (SELECT DISTINCT c_custkey AS ck2, l_suppkey AS sk2 FROM {_CS}) v ON v.ck2 = b.ck AND v.sk2 = s_suppkey WHERE p_type = 'PROMO' AND s_acctbal >= 5000",
    "w11": f"SELECT DISTINCT 'C' || ck AS x, 'P' || pk AS y, s_name AS e FROM (SELECT DISTINCT c_custkey AS ck, l_partkey AS pk FROM {_CS} "
    f"JOIN nation ON n_nationkey = c_nationkey JOIN region ON r_regionkey = n_regionkey WHERE {_SEG} AND r_name = 'ASIA') b "
    f"JOIN (SELECT DISTINCT c_custkey AS ck2, l_suppkey AS sk FROM {_CS}) v ON ck2 = ck JOIN supplier ON s_suppkey = sk WHERE s_acctbal >= 5000",
    "w12": _W12,
    "w13": _W12 + " AND n_regionkey = 0",
    "w14": _W12 + " AND n_regionkey IN (SELECT r_regionkey FROM region WHERE r_name = 'ASIA')",
}

# Query traits as published (patterns, join variables), and locality.
TRAITS = {f"w{i:02d}": t for i, t in enumerate([(2, 1), (2, 1), (3, 1), (4, 2), (5, 3), (5, 3), (5, 3), (5, 3), (6, 3), (6, 3), (8, 4), (9, 4), (9, 4), (10, 5)], 1)}
LOCAL_TWO_HOP = ("w02", "w04", "w09", "w10")
LOCAL_THREE_WAY = ("w01", "w02", "w03")
#: Published result sizes at 1e9 triples, for selectivity classes.
PUBLISHED_ROWS = [3.7e9, 1900, 282.2e3, 93, 56.1e6, 7.9e6, 25.1e6, 504.3e6, 2528, 439.9e3, 1647, 12.5e6, 871, 1413]


def selectivity_class(rows: float, triples: float = 1e9) -> str:
    """Selective below 0.5e6 and non-selective above 7.5e6 answers at 1e9 triples, in proportion."""
    scale = triples / 1e9
    return "selective" if rows < 0.5e6 * scale else "non-selective" if rows > 7.5e6 * scale else "between"


SHAPES = ("chain", "star", "thin", "dense")


def generate_query(shape: str, size: int, seed: int = 0) -> BgpQuery:
    """A synthetic query: a chain, a star, or a random connected one with many (thin: a tree
    whose patterns mostly continue a path) or few (dense) variables."""
    rng = random.Random(f"{shape}/{size}/{seed}")
    if shape == "chain":
        sets = [{f"v{i}", f"v{i + 1}"} for i in range(size)]
    elif shape == "star":
        sets = [{"v0", f"l{i}"} for i in range(size)]
    elif shape == "thin":
        sets = [{"v0", "v1"}]
        for i in range(1, size):
            at = f"v{i}" if rng.random() < 0.85 else f"v{rng.randrange(i + 1)}"
            sets.append({at, f"v{i + 1}"})
    elif shape == "dense":
        names = [f"v{i}" for i in range(max(2, (size + 2) // 3))]
        sets = [{names[0], names[1]}]
        while len(sets) < size:
            have = sorted(set().union(*sets))
            sets.append({rng.choice(have), *rng.sample(names, rng.randint(1, min(2, len(names))))})
    else:
        raise ValueError(shape)
    return shape_query([sorted(s) for s in sets], name=f"{shape}-{size}-{seed}")


def synthetic_queries(per_size: int = 3, sizes=range(1, 11), seed: int = 42) -> list[tuple[str, BgpQuery]]:
    """Four shapes by ten sizes by three: 120 queries of 5.5 patterns on average."""
    return [(s, generate_query(s, n, seed + k)) for s in SHAPES for n in sizes for k in range(per_size)]
