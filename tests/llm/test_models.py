"""op4 and op9 against brute force: pairwise slopes by a loop over all pairs, language sets by exact sets."""

import numpy as np
import zlib

from pyspark.sql import functions as F

from deepsample.llm import common, langid, quality


def test_slopes_equal_a_loop_over_all_pairs(monkeypatch):
    monkeypatch.setattr(quality, "PAIR_BLOCK", 20)
    rng = np.random.default_rng(1)
    good, bad, w = rng.standard_normal((13, 4)) + 0.5, rng.standard_normal((7, 4)), rng.standard_normal(4)
    grad, curve = np.zeros(4), np.zeros((4, 4))
    for x in good:
        for y in bad:
            d = x - y
            p = 1 / (1 + np.exp(d @ w))
            grad += p * d / 91
            curve += p * (1 - p) * np.outer(d, d) / 91
    got = quality.slopes(good, bad, w)
    assert np.allclose(got[0], grad) and np.allclose(got[1], curve)


def test_fit_is_the_maximum_of_the_pairwise_likelihood():
    rng = np.random.default_rng(2)
    x = rng.standard_normal((120, quality.N_FEATURES)) * (np.arange(quality.N_FEATURES) < 5)
    y = (x[:, 0] - 0.5 * x[:, 1] + 0.7 * rng.standard_normal(120) > -0.8).astype(int)
    model = quality.fit(x, y)

    def likelihood(w):
        z = np.clip((x - model.mean) / model.scale, -8, 8) @ w
        return np.mean([-np.log1p(np.exp(-(z[i] - z[j]))) for i in np.flatnonzero(y == 1) for j in np.flatnonzero(y == 0)]) - quality.RIDGE / 2 * w @ w

    best = likelihood(model.weights)
    assert all(likelihood(model.weights + 0.05 * rng.standard_normal(len(model.weights))) < best for _ in range(20))
    score = model.score(x)
    assert ((score >= quality.CUT).sum() - y.sum()) in (0, 1) and np.array_equal(np.argsort(score), np.argsort(model.raw(x)))


def test_slopes_in_tasks_equal_those_of_all_pairs(spark):
    rng = np.random.default_rng(3)
    x = rng.random((700, quality.N_FEATURES)).astype(np.float32)
    y = (x[:, 0] + 0.3 * rng.standard_normal(700) > 0.3).astype(int)
    rows = spark.createDataFrame([(int(a), b.tobytes()) for a, b in zip(y, x)], "y int, x binary").repartition(5)
    for w in (np.zeros(quality.N_FEATURES), rng.standard_normal(quality.N_FEATURES)):
        model = quality.Model(x.mean(0).astype(float), x.std(0) + 1e-3, w, 0.0, 1.0)
        z = model.standard(x.astype(float))
        want, got = quality.slopes(z[y == 1], z[y == 0], w), quality.slopes_of(rows, model)
        assert np.allclose(got[0], want[0], atol=1e-6)
        assert np.linalg.norm(got[1] - want[1]) < 0.03 * np.linalg.norm(want[1]) and np.linalg.eigvalsh(got[1]).min() > -1e-9


def test_every_labelled_row_trains_wherever_it_is_fitted(spark, sf):
    docs, labels = common.table(spark, sf, "documents"), common.table(spark, sf, "labels")
    here, there = quality.train(docs, labels), quality.train(docs, labels, 20)
    assert quality.training_rows(docs, labels).count() > 40
    assert np.allclose(here.weights, there.weights, atol=1e-3)
    assert np.isclose(here.threshold, there.threshold, atol=1e-3) and np.isclose(here.slope, there.slope, rtol=1e-3)


def test_order_statistics_are_exact(spark):
    values = [0.0] * 40 + [1e-12 * i for i in range(50)] + [float(i * i) for i in range(60)] + [-1e9]
    scores = spark.createDataFrame([(v,) for v in values], "s double")
    assert [quality.nth(scores, k) for k in (0, 1, 45, 60, 90, 149, 150)] == [sorted(values)[k] for k in (0, 1, 45, 60, 90, 149, 150)]


def test_filters_equal_exact_sets_but_for_false_positives(spark, sf):
    docs = common.table(spark, sf, "documents")
    filters = langid.train(docs)
    rows = docs.where(F.col("lang").isNotNull()).collect()
    learned = [r for r in rows if zlib.crc32(str(r.doc_id).encode()) % 4 != 2]
    counts = {}
    for r in learned:
        h, n = np.unique(langid.grams(r.text) if langid.grams(r.text) is not None else np.zeros(0, np.uint64), return_counts=True)
        for g, k in zip(h.tolist(), n.tolist()):
            counts.setdefault(g, {}).setdefault(r.lang, 0)
            counts[g][r.lang] += k
    totals = {g: sum(c.get(g, 0) for c in counts.values()) for g in filters.langs}
    assert filters.langs == sorted({r.lang for r in learned}) and filters.n_slots == langid.n_slots(len(counts))
    exact = {}
    for g, c in counts.items():
        rate = {lang: n / totals[lang] for lang, n in c.items()}
        exact[g] = np.array([rate.get(lang, 0) >= langid.SHARE * max(rate.values()) for lang in filters.langs])
    same = 0
    for r in rows:
        h = langid.grams(r.text)
        if h is None:
            continue
        a, b, c = langid.slots(h, filters.n_slots)
        got = np.unpackbits(filters.table[a] & filters.table[b] & filters.table[c], axis=1, bitorder="little", count=len(filters.langs))
        want = np.array([exact.get(g, np.zeros(len(filters.langs), bool)) for g in h.tolist()], bool).reshape(len(h), len(filters.langs))
        assert (got >= want).all()  # no false negative
        new = np.unique(h, return_index=True)[1]
        assert ((got[new] > want[new]).sum(0) <= 5 + 4 * filters.false_rate * len(new)).all()
        same += filters.langs[int(np.argmax(want.sum(0)))] == filters.predict(r.text)[0]
    assert same >= 0.98 * len(rows)


def test_language_on_empty_and_repeated_rows(spark, sf):
    docs = common.table(spark, sf, "documents").withColumns({c: F.lit("x") for c in ("h", "n", "word", "bits", "held_out")})
    once, twice = langid.train(docs), langid.train(docs.union(docs))
    assert np.array_equal(once.table, twice.table)
    got = sorted(map(tuple, langid.predict(docs.union(docs), once).collect()))
    assert got == sorted(2 * [tuple(r) for r in langid.predict(docs, once).collect()])
    assert langid.predict(docs.limit(0), once).count() == 0
