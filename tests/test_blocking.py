import random
from itertools import combinations

import pytest

from skipblocks import analyzer, clustering, exact, objective, skipping, workload
from skipblocks import predicates as P
from skipblocks.catalog import BlockCatalog, BlockRef, size_estimate
from skipblocks.features import Feature, FeatureSet
from skipblocks.plans.analysis import TOY


def test_worked_log():
    w = analyzer.Workload(TOY)
    assert [len(x) for x in w.augmented()] == [2, 3, 3]
    two = analyzer.mine(w, 2)
    assert sorted(b.bit_count() for b in two.values()) == [2, 2, 3]
    kept = analyzer.drop_redundant(w, two, 2)
    assert [(c.gain, len(c.items)) for c in kept] == [(2, 2)]
    assert [c.gain for c in analyzer.drop_redundant(w, analyzer.mine(w, 3), 3)] == [3]
    assert len(analyzer.analyze(TOY, 10, 1).features) == 3


def test_worked_blocks():
    fs = FeatureSet(tuple(Feature(P.conjunction(P.eq(c, 1)), w) for c, w in (("a", 1), ("b", 1), ("c", 10))))
    unions = [0b011, 0b110, 0b001]
    assert objective.block_value(unions[0], 2, fs.weights) == 20
    query = P.conjunction(P.eq("a", 1), P.eq("b", 1))
    assert skipping.query_vector(query, fs) == 0b100
    cat = BlockCatalog({1: fs}, [BlockRef(str(k), "all", k, 2, 0, u) for k, u in enumerate(unions)])
    assert [b.block_no for b in skipping.surviving(query, cat)] == [0]
    assert [b.block_no for b in skipping.surviving(P.conjunction(P.eq("c", 1)), cat)] == [1]
    assert len(skipping.surviving(P.conjunction(P.cmp("z", ">", 1)), cat)) == 3
    assert len(skipping.surviving(query, cat.invalidated({"2"}))) == 2


def test_gains_add_up_to_covered_queries():
    log = workload.generate(12, 3)
    w = analyzer.Workload(log)
    for n in (2, 4):
        sets = analyzer.mine(w, n, 3)
        kept = analyzer.drop_redundant(w, sets, n)
        covered = 0
        for c in kept:
            covered |= c.queries
        assert sum(c.gain for c in kept) == covered.bit_count() and all(c.gain >= n for c in kept)
        for s, b in list(sets.items())[:60]:
            from skipblocks.implication import set_implies

            assert b.bit_count() == sum(set_implies(q.filter, w.conjunction(s)) for q in log)


def test_merge_delta_is_value_change():
    rng = random.Random(1)
    for _ in range(200):
        m = rng.randint(1, 8)
        weights = [rng.randint(0, 9) for _ in range(m)]
        a, b = ((rng.randrange(1 << m), rng.randint(1, 50)) for _ in range(2))
        d = objective.merge_delta(a, b, weights)
        assert d == objective.layout_value([(a[0] | b[0], a[1] + b[1])], weights) - objective.layout_value([a, b], weights) <= 0


@pytest.mark.parametrize("seed", range(12))
def test_engines_agree(seed):
    rng = random.Random(seed)
    m = rng.randint(2, 70 if seed % 3 == 0 else 7)
    vectors = sorted({rng.randrange(1 << m) for _ in range(rng.randint(1, 40))})
    counts = [rng.randint(1, 30) for _ in vectors]
    weights = [rng.randint(1, 5) for _ in range(m)]
    for kw in ({"min_rows": rng.randint(5, 60)}, {"min_rows": 0, "blocks": 3}):
        a, b = (sorted((sorted(c.members), c.union, c.rows, c.name) for c in e(vectors, counts, weights, **kw)) for e in clustering.ENGINES.values())
        assert a == b
        assert sorted(k for c in a for k in c[0]) == list(range(len(vectors)))
        if "blocks" not in kw:
            small = [c for c in a if c[2] < kw["min_rows"]]
            assert len(small) <= 1 and all(c[2] < 2 * kw["min_rows"] or len(c[0]) == 1 for c in a)


def test_degenerate_inputs():
    assert clustering.nearest_blocks([], [], [1], 5) == []
    (one,) = clustering.nearest_blocks([3], [100], [1, 1], 5)
    assert one.rows == 100
    (one,) = clustering.nearest_blocks([1, 2], [1, 1], [1, 1], 100)
    assert one.rows == 2 and one.union == 3


def test_greedy_against_optimum():
    rng = random.Random(5)
    for _ in range(10):
        vectors = rng.sample(range(64), 6)
        best, _ = exact.best_balanced(vectors, 2, [1] * 6)
        own = clustering.heap_blocks(vectors, [1] * 6, [1] * 6, 2)
        assert objective.layout_value([(c.union, c.rows) for c in own], [1] * 6) <= best
        k_best, _ = exact.best_k_way(vectors, 3, [1] * 6)
        assert k_best >= best


def test_bisection_identity():
    rng = random.Random(2)
    for _ in range(40):
        edges = [rng.sample(range(6), rng.randint(2, 4)) for _ in range(4)]
        vectors = exact.bisection_to_vectors(edges, 6)
        for half in combinations(range(6), 3):
            other = [v for v in range(6) if v not in half]
            union = lambda vs: __import__("functools").reduce(lambda a, b: a | b, (vectors[v] for v in vs))
            value = objective.layout_value([(union(half), 3), (union(other), 3)], [1] * 4)
            inside = [sum(set(e) <= set(side) for e in edges) for side in (half, other)]
            assert value == 3 * inside[0] + 3 * inside[1]


def test_zipf_and_catalog_size():
    assert round(workload.zipf_share(1, 5, 3.0), 3) == 0.843
    blocks, size = size_estimate(100 * 10**12, 128 * 10**6, 128)
    assert blocks < 1_000_000 and 12.4e6 < size < 13.2e6


def test_sets_of_any_size_are_mined(spark):
    """Five conditions that always come together: the strictest feature holds them all, in every engine."""
    log = [workload.Query(k, "q", P.conjunction(*[P.eq(c, 1) for c in "abcde"])) for k in range(6)] + [workload.Query(6 + k, "q", P.conjunction(P.eq("a", 1))) for k in range(6)]
    w = analyzer.Workload(log)
    best = analyzer.analyze(log, 10, 4).features
    assert {len(f.filter.predicates) for f in best} == {1, 5}
    sets = analyzer.mine(w, 4)
    assert len(sets) == 31 and max(map(len, sets)) == 5
    tx = analyzer.transactions(spark, w)
    for found in (analyzer.mine_levelwise(tx, 4), analyzer.mine_fpgrowth(tx, 4)):
        assert {tuple(r["items"]): r["freq"] for r in found.collect()} == {s: b.bit_count() for s, b in sets.items()}


def test_many_vectors_in_one_partition(spark):
    """Past the bound, vectors that differ only in light features start as one; every row keeps a block that covers it."""
    rng = random.Random(6)
    vectors = rng.sample(range(1 << 16), 20_000)
    weights = [1 + k for k in range(16)]
    counts = spark.createDataFrame([("p", v, 1 + v % 3) for v in vectors], "part_key string, fv long, n long")
    made = clustering.bottom_up(counts, weights, 400, most_vectors=1000).collect()
    assert sorted(r.fv for r in made) == sorted(vectors)
    rows = {}
    for r in made:
        assert r.fv & ~r.union_vec == 0
        rows[r.block_no] = rows.get(r.block_no, 0) + 1 + r.fv % 3
    assert all(rows[r.block_no] == r.block_rows for r in made) and sorted(rows.values())[1] >= 400
    words = counts.selectExpr("part_key", "array(fv) AS fv", "n")
    again = clustering.bottom_up(words, weights, 400, most_vectors=1000).collect()
    assert {r.fv[0]: r.block_no for r in again} == {r.fv: r.block_no for r in made}


def test_planning_by_arrays_is_block_by_block():
    from datetime import datetime

    rng = random.Random(8)
    fs = FeatureSet(tuple(Feature(P.conjunction(P.eq("s", c)), 1) for c in "abc"))

    def zone():
        if rng.random() < 0.1:
            return None, None, 3
        return tuple(sorted(rng.choices("abcdef", k=2))) + (0,)

    blocks = []
    for k in range(300):
        ranges = {"s": zone(), "x": tuple(sorted(rng.choices(range(50), k=2))) + (0,), "t": tuple(sorted(datetime(2024, 1, rng.randint(1, 28)) for _ in range(2))) + (0,)}
        for c in list(ranges):
            if rng.random() < 0.1:
                del ranges[c]
        blocks.append(BlockRef(str(k), f"p{k % 7}", k, k, 0, rng.randrange(8), ranges))
    cat = BlockCatalog({1: fs}, blocks)
    for _ in range(200):
        q = P.conjunction(*rng.sample([P.eq("s", rng.choice("abcz")), P.isin("s", ("a", "f")), P.cmp("x", "<", rng.randrange(50)), P.between("x", 10, 20, True), P.cmp("t", ">", datetime(2024, 1, rng.randint(1, 28))), P.any_of(P.eq("x", 3), P.eq("s", "b")), P.cmp("s", "<", "c"), P.colcmp("s", "<", "x")], rng.randint(0, 4)))
        want = [b for b in blocks if not q.unsatisfiable and skipping.passes(b.union, skipping.query_vector(q, fs), fs.full) and skipping.range_check(q, b.ranges)]
        assert list(skipping.plan_scan(cat, q, None, ("feature", "range")).blocks) == want


def test_filters_as_plain_values():
    from datetime import date, datetime

    from skipblocks.predicates import from_plain, to_plain

    c = P.conjunction(P.isin("a", (1, 2.5)), P.between("t", datetime(2024, 1, 1), datetime(2024, 2, 1), True), P.cmp("d", ">", date(2024, 1, 1)), P.like("s", "x%"), P.udf("f", "a", "b", duck="g"), P.any_of(P.eq("a", "it's"), P.cmp("b", "<>", 3)), P.colcmp("a", "<", "b"))
    import json

    assert from_plain(json.loads(json.dumps(to_plain(c)))) == c
