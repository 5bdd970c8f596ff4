"""op7 against brute force on many documents, with repeats, reordered passages, templates and other scripts."""

import resource
import time

import numpy as np
import pytest

from deepsample.llm import decontaminate
from test_operators import _brute_coverage

N = 240


def _made(seed):
    rng = np.random.default_rng(seed)
    word = lambda v, n: [f"w{i}" for i in rng.integers(0, v, n)]
    template = [f"t{i}" for i in range(12)]
    items = [template + word(400, rng.integers(8, 30)) for _ in range(20)] + [word(3, 25), word(2, 12), ["x"] * 18, ["only", "three", "words"], ["日本語の文章です"]]
    docs = []
    for n in range(N):
        own, goal = word(400 if n % 3 else 4, rng.integers(0, 50)), items[n % len(items)]
        cut = len(goal) // 2
        own[len(own) // 2 : len(own) // 2] = ([], goal, goal[cut:] + ["zz"] + goal[:cut], goal[: cut - 1], template, goal[:4] + ["x"] * 30 + goal[4:])[n % 6]
        docs.append((n, ("; ", " ", "\n")[n % 3].join(own)))
    return docs, [(i, " ".join(w)) for i, w in enumerate(items)]


@pytest.mark.parametrize("broadcast", [True, False])
def test_equals_brute_force_on_many_documents(spark, monkeypatch, broadcast):
    if not broadcast:
        monkeypatch.setattr(decontaminate, "SMALL_ROWS", 0)
        monkeypatch.setattr(decontaminate, "SMALL_CHARS", 0)
        monkeypatch.setattr(decontaminate, "ITEMS_AT_ONCE", 2)
    docs, items = _made(1)
    want = {(d, i): share for d, text in docs for i, goal in items if (share := _brute_coverage(text, goal)) >= 0.5}
    rows, bench = spark.createDataFrame(docs * 2, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string")
    got = sorted((r.doc_id, r.item_id, r.coverage) for r in decontaminate.contaminated(rows, bench).collect())
    assert len(want) > 60 and got == sorted((d, i, share) for (d, i), share in want.items() for _ in range(2))
    clean = decontaminate.keep_clean(rows, bench)
    assert sorted(r.doc_id for r in clean.collect()) == sorted(2 * [d for d, _ in docs if d not in {d for d, _ in want}])


def test_a_shared_template_makes_no_candidates(spark):
    docs, items = _made(2)
    index = decontaminate.Index(spark.createDataFrame(items, "item_id long, text string"))
    template = decontaminate.windows(decontaminate.token_hashes(" ".join(f"t{i}" for i in range(12))), 5).view(np.int64)
    by_item = {}
    for r in index.seeds.collect():
        by_item.setdefault(r.item, set()).add(r.h)
    left = sum(not by_item[x.item].isdisjoint(template.tolist()) for x in index.texts.collect() if x.text.startswith("t0 ") and len(x.text.split()) > 26)
    assert left == 0


def test_tokens():
    assert decontaminate.tokens("Don’t “stop” — 日本語x é_a İb éa") == ["don", "t", "stop", "日", "本", "語", "x", "é", "a", "i̇b", "éa"]
    texts = ["", None, "  a b", "a b ", "日本", "x" * 100_000, "a  b, c" * 1000, "ab " * 700_000]
    assert all(len(decontaminate.token_hashes(t)) == len(decontaminate.tokens(t)) for t in texts)
    assert len(set(decontaminate.token_hashes("ab " * 700_000).tolist())) == 1


def test_long_repeats_take_little_time_and_memory():
    before, began = resource.getrusage(resource.RUSAGE_SELF).ru_maxrss, time.time()
    assert decontaminate.coverage(["a"] * 200_000, ["a"] * 20_000) == 1.0
    assert decontaminate.coverage(["a"] * 200_000, ["a"] * 10_000 + ["b"] * 2_000) >= 0.8
    assert time.time() - began < 20 and resource.getrusage(resource.RUSAGE_SELF).ru_maxrss - before < 500_000
