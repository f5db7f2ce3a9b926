import random

from skipblocks import clustering, experiments, metrics, workload
from skipblocks.reduction import month_key
from skipblocks.storage import written
from skipblocks.tables import wide


def test_engines_agree_on_many_ties():
    for seed in range(30):
        r = random.Random(seed)
        features = r.choice((3, 8, 30, 70))
        vectors = sorted({r.getrandbits(features) & r.getrandbits(features) for _ in range(r.randint(2, 90))})
        counts = [r.choice((1, 1, 1, 2, 9)) for _ in vectors]
        weights = [r.choice((0, 1, 1, 5, 1 << 26)) for _ in range(features)]
        for most in (None, 1, 4):
            found = [sorted((c.name, c.union, c.rows, sorted(c.members)) for c in engine(vectors, counts, weights, 8, most)) for engine in clustering.ENGINES.values()]
            assert found[0] == found[1]


def test_sweep_evaluates_features_once(spark, sf, monkeypatch):
    df = written(wide(spark, sf), "wide")
    train, test, grid, least = workload.generate(100, 1), workload.generate(2, 2), (1, 10, 40), 20
    every = experiments.wide_features(train, 40)
    needed, expected = metrics.needed_rows(df, test), []
    for m in grid:
        fs = metrics.prefix(every, m)
        c = experiments.feature_catalog(df, fs, least, month_key("o_orderdate"), experiments.WIDE_RANGES)
        r = metrics.scan_report(spark, "", c, test, needed, "o_orderdate")
        vectors = metrics.vector_growth(df, every, [len(fs)])[0][1]
        expected.append((m, len(fs), vectors, len(c.blocks), 100 * sum(x[4] for x in r) / sum(x[3] for x in r), sum(x[4] for x in r) / max(1, sum(x[5] for x in r))))
    calls = []
    for module in (experiments, metrics):
        plain = module.featurize
        monkeypatch.setattr(module, "featurize", lambda *a, plain=plain: calls.append(1) or plain(*a))
    found = experiments.sweep_features(spark, df, train, test, grid, least)
    assert [tuple(r) for r in found.collect()] == expected
    assert len(calls) == 1
