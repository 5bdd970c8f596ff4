"""The corpus operators against brute force, round trips and held-out labels, and their defined cases."""

import hashlib
import html as entities
import re
import zlib

import duckdb
import numpy as np
from deepsample import _tokenizer_assets
import pyarrow.parquet as pq
import pytest
import tiktoken  # noqa: F401
import xxhash
from pyspark.sql import functions as F
from tokenizers import Tokenizer

import corpus_pipeline
from deepsample.llm import ann, bpe, chat, common, decontaminate, html, langid, linededup, quality, shingledup, simhash, tokenfile
from deepsample.llm.queries import ORACLES, QUERIES

VOCABULARY, PATTERN = _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN
DOCS = "doc_id long, text string, lang string, source string, n_chars long"


@pytest.fixture(scope="module")
def documents(spark, sf):
    return common.table(spark, sf, "documents")


@pytest.fixture(scope="module")
def odd(spark):
    """Nulls, empty and blank texts, ties, repeated rows, a long text, and columns whose names could clash."""
    texts = [None, "", "   \n \t", "a b c d e f", "a b c d e f", "x" * 50_000, "word " * 30_000, "l1\nl2\nl3\nl4\nl1\nl2\nl3\nl4", "\n\n\n", "éß 日本語 ?!"]
    rows = [(i, t, "en" if i % 2 else None, "s", len(t or "")) for i, t in enumerate(texts)] + [(3, texts[3], None, None, None), (None, "no id here", "en", "s", 10)]
    df = spark.createDataFrame(rows, DOCS)
    return df.withColumns({c: F.lit(1) for c in ("fp", "id", "key", "ids", "score", "u", "v", "root", "count")})


def _sql(sf, sql):
    con = duckdb.connect()
    for t in ("documents", "conversations"):
        con.execute(f"create view {t} as select * from '{sf}/{t}.parquet'")
    done = con.execute(sql)
    return [d[0] for d in done.description], done.fetchall()


@pytest.mark.parametrize("name", ["op5_line_dedup", "op10_chat_formatting"])
def test_twins(spark, sf, name):
    got = QUERIES[name](spark, sf)
    columns, rows = _sql(sf, ORACLES[name])
    assert sorted(tuple(r[c] for c in columns) for r in got.collect()) == sorted(rows)


# op1 --------------------------------------------------------------------------------------------------------------
def _exact(vectors, k=20):
    ids, x = np.array([v[0] for v in vectors]), np.array([v[1] for v in vectors], float)
    out = {}
    for q in np.flatnonzero(ids % 20 == 0):
        s = (x * x[q]).sum(1)
        s[ids == ids[q]] = -np.inf
        best = np.lexsort((ids, -s))[: min(k, len(ids) - 1)]
        out[int(ids[q])] = [(int(ids[b]), s[b]) for b in best]
    return out


def test_ann_recall_and_scores(spark, sf):
    got = {}
    for r in QUERIES["op1_adaptive_dimension_scan"](spark, sf).orderBy("query_id", "rank").collect():
        got.setdefault(r.query_id, []).append((r.vec_id, r.score))
    want = _exact([(r.vec_id, r.embedding) for r in common.table(spark, sf, "embeddings").collect()])
    assert set(got) == set(want)
    assert np.mean([len({a for a, _ in got[q]} & {a for a, _ in want[q]}) / len(want[q]) for q in want]) >= 0.95
    assert all(dict(want[q]).get(v, s) == s for q in got for v, s in got[q])


def test_ann_with_several_lists_and_a_hot_group(spark):
    rng = np.random.default_rng(1)
    rows = rng.standard_normal((3000, 24)).astype(np.float32)
    rows[1000:2000] = rows[1000] * (1 + 1e-4 * rng.standard_normal((1000, 1)).astype(np.float32))
    df = spark.createDataFrame([(i, r.tolist()) for i, r in enumerate(rows)], "vec_id long, embedding array<float>")
    got = {}
    for r in ann.search(df, list_rows=200).collect():
        got.setdefault(r.query_id, set()).add(r.vec_id)
    want = _exact(list(enumerate(rows)))
    assert np.mean([len(got[q] & {a for a, _ in want[q]}) / 20 for q in want]) >= 0.9


def test_ann_odd_vectors(spark):
    nan, inf = float("nan"), float("inf")
    rows = [(0, [1.0, 0.0]), (20, [0.0, 2.0]), (1, [1.0, 1.0]), (2, [1.0, 1.0]), (3, None), (4, [0.0, 0.0]), (5, [nan, 1.0]), (6, [inf, 1.0]), (7, [None, 1.0]), (8, [1.0]), (2, [3.0, 3.0]), (None, [1.0, 1.0]), (40, None)]
    got = ann.search(spark.createDataFrame(rows, "vec_id long, embedding array<double>").withColumn("list", F.lit(1)))
    assert [(r.query_id, r.rank, r.vec_id, r.score) for r in got.orderBy("query_id", "rank").collect()] == [(0, 1, 2, 3.0), (0, 2, 1, 1.0), (0, 3, 20, 0.0), (20, 1, 2, 6.0), (20, 2, 1, 2.0), (20, 3, 0, 0.0)]
    assert ann.search(spark.createDataFrame([], "vec_id long, embedding array<float>")).count() == 0


# op2 --------------------------------------------------------------------------------------------------------------
def _components(prints):
    up = {}

    def find(i):
        while up.setdefault(i, i) != i:
            up[i] = up[up[i]]
            i = up[i]
        return i

    ids = list(prints)
    values = np.array([prints[i] for i in ids], np.uint64)
    for n, i in enumerate(ids):
        find(i)
        for m in np.flatnonzero(np.bitwise_count(values[:n] ^ values[n]) <= 2):
            a, b = find(i), find(ids[m])
            up[max(a, b)] = min(a, b)
    return {i: find(i) for i in ids}


def _plain_fingerprint(text):
    words = [w for w in re.split("[\x20\x09-\x0d]+", "".join(c.lower() if "A" <= c <= "Z" else c for c in text or "")) if w]
    shingles = [" ".join(words[i : i + 3]) for i in range(max(1, len(words) - 2))] if words else []
    hashes = [xxhash.xxh64_intdigest(s.encode(), 42) for s in shingles]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))


def test_simhash_equals_brute_force(spark, sf, documents):
    got = {r.doc_id: r for r in QUERIES["op2_simhash_near_dedup"](spark, sf).collect()}
    prints = {r.doc_id: _plain_fingerprint(r.text) for r in documents.collect()}
    assert {i: int(r.fingerprint, 16) for i, r in got.items()} == prints
    assert {i: r.component_id for i, r in got.items()} == _components(prints)


@pytest.mark.parametrize("max_shard", [simhash.MAX_SHARD, 3])
def test_links_keep_every_component_however_shards_are_cut(spark, max_shard):
    rng = np.random.default_rng(2)
    base = rng.integers(0, 2**63, 40)
    prints = {int(b) for b in base}
    for b in base[:20]:  # chains of one and two bit steps
        v = int(b)
        for _ in range(12):
            v ^= (1 << int(rng.integers(63))) | (1 << int(rng.integers(63)))
            prints.add(v)
    df = spark.createDataFrame([(p,) for p in sorted(prints)], "fp long")
    edges = simhash.links(df, max_shard)
    roots = {r.u: r.root for r in simhash.components(edges).collect()}
    want = _components({p: p for p in prints})
    assert {p: roots.get(p, p) for p in prints} == want


def test_bk_tree_finds_what_a_scan_finds():
    rng = np.random.default_rng(3)
    values = [int(v) for v in rng.integers(0, 1 << 10, 400)]
    tree = simhash.BKTree()
    for n, v in enumerate(values):
        assert sorted(tree.near_then_add(v)) == [m for m in range(n) if (values[m] ^ v).bit_count() <= 2]


def test_simhash_odd(spark, odd):
    got = simhash.near_dups(odd).collect()
    assert len(got) == odd.count()
    zero = {r.doc_id for r in got if r.fingerprint == "0" * 16}
    assert zero == {0, 1, 2, 8} and {r.component_id for r in got if r.doc_id in zero} == {0}
    kept = simhash.keep_one(odd)
    assert kept.columns == odd.columns and sorted(r.doc_id for r in kept.collect() if r.doc_id is not None)[:2] == [0, 3]
    assert kept.where("doc_id = 3").count() == 1 and kept.where("doc_id is null").count() == 1
    assert simhash.near_dups(odd.limit(0)).count() == 0


# op3 --------------------------------------------------------------------------------------------------------------
def test_html_equals_a_reading_of_these_pages(spark, sf):
    pages = {r.page_id: r.html for r in common.table(spark, sf, "pages").collect()}
    for r in QUERIES["op3_html_extraction"](spark, sf).collect():
        article = re.search("<article>(.*)</article>", pages[r.page_id], re.S)[1]
        blocks = (" ".join(entities.unescape(re.sub("<[^>]*>", "", b.replace("<br>", " "))).split()) for b in re.split("</?(?:p|h1)>", article))
        assert r.text == "\n\n".join(b for b in blocks if b) and r.n_chars == len(r.text)


@pytest.mark.parametrize(
    "page,text",
    [
        (None, ""),
        ("", ""),
        ("<p>one<p>two &lt;3", "one\n\ntwo <3"),
        ("plain only", "plain only"),
        ("<body><div class='cookie-notice'>We use cookies, and more of them.</div><article><header><h1>T</h1></header><p>Long enough, this paragraph is, to be scored.</p><script>x('<p>no</p>')</script><!-- <p>no</p> --></article><section id=comments><p>Nice, very nice, thanks a lot for all of this.</p></section>", "T\n\nLong enough, this paragraph is, to be scored."),
        ("<main><form><p>Sign up, please, for the newsletter, it is free.</p></form><p>A first paragraph, with text, that counts.</p><ul><li>item one</li><li>item two</li></ul></main><aside><p>See also this, and that, and the other thing.</p></aside>", "A first paragraph, with text, that counts.\n\nitem one\n\nitem two"),
        ("<article><p>a\n b<br>c</p><p><b>bold<p>next</b> end</article>", "a b c\n\nbold\n\nnext end"),
    ],
)
def test_html_cases(page, text):
    assert html.extract(page) == text


# op4, op9 ---------------------------------------------------------------------------------------------------------
def test_quality_on_the_held_out_fold(spark, sf):
    sf = sf.replace("0.001", "0.01")
    got = QUERIES["op4_quality_classifier"](spark, sf)
    judged = got.join(common.table(spark, sf, "labels"), "doc_id").where("held_out")
    assert judged.where("predicted = quality").count() / judged.count() >= 0.95
    r = got.agg(F.min("score"), F.max("score"), F.count_if((F.col("score") >= 0.7) != (F.col("predicted") == 1))).first()
    assert 0 <= r[0] <= r[1] <= 1 and r[2] == 0
    assert got.where("held_out").count() == sum(zlib.crc32(str(x.doc_id).encode()) % 4 == 2 for x in got.collect())


def test_quality_odd(spark, odd):
    labels = spark.createDataFrame([(3, 1, 0), (7, 0, 0), (7, None, 0), (None, 1, 0)], "doc_id long, quality int, toxic int")
    for lab in (labels, labels.limit(0), labels.where("quality = 1")):
        model = quality.train(odd, lab)
        assert quality.score(odd, model).count() == odd.count()
        assert quality.keep_good(odd, model).columns == odd.columns
    assert quality.score(odd, quality.train(odd, labels.limit(0))).agg(F.min("score")).first()[0] == 1.0
    assert quality.score(odd.limit(0), model).count() == 0


def _trained_ids():
    return [i for i in range(400) if zlib.crc32(str(i).encode()) % 4 != 2]


def test_quality_with_repeated_ids_learns_both_classes(spark):
    hot, good, *bad = _trained_ids()[:10]  # the least ids have many texts
    rows = [(i, f"A fine sentence, number {n}, that reads well.") for i in (hot, good) for n in range(60)] + [(i, "$$ 1 % # 2 @@ 3 " * 3) for i in bad]
    labels = [(hot, 1)] * 50 + [(good, 1)] + [(i, 0) for i in bad]
    model = quality.train(spark.createDataFrame(rows * 2, "doc_id long, text string"), spark.createDataFrame(labels, "doc_id long, quality int"), 20)
    assert model.constant is None
    got = quality.score(spark.createDataFrame(rows[:1] + rows[-1:], "doc_id long, text string"), model)
    assert [r.predicted for r in got.orderBy("doc_id").collect()] == [1, 0]


def test_language_with_a_repeated_id_learns_the_others(spark):
    ids = sorted(_trained_ids()[:10], key=lambda i: spark.range(1).select(F.xxhash64(F.lit(i).cast("long"))).first()[0])
    rows = [(ids[0], "the words of this text", "en")] * 50 + [(i, "ces mots sont pour elle", "fr") for i in ids[1:]]
    filters = langid.train(spark.createDataFrame(rows, "doc_id long, text string, lang string"), 10)
    assert filters.langs == ["en", "fr"]


def test_a_rare_language_keeps_its_grams_beside_a_large_alphabet(spark):
    many = "".join(map(chr, np.random.default_rng(5).integers(0x4E00, 0x9F00, 220_000)))  # some 440,000 n-grams
    ids = _trained_ids()
    rows = [(i, many, "zh") for i in ids[:4]] + [(i, "rare words of few texts", "en") for i in ids[4:6]]
    filters = langid.train(spark.createDataFrame(rows, "doc_id long, text string, lang string"))
    assert filters.predict("rare words")[0] == "en"


def test_language_on_the_held_out_fold(spark, sf, documents):
    got = QUERIES["op9_language_id"](spark, sf).join(documents.select("doc_id", "lang"), "doc_id").where("held_out")
    assert got.where("lang = lang_pred").count() / got.count() >= 0.97


def test_language_odd(spark, odd):
    got = {r.doc_id: r for r in langid.predict(odd, langid.train(odd)).collect()}
    assert {i for i in got if got[i].lang_pred == "und"} == {0, 1, 2, 8}
    assert langid.predict(odd, langid.train(odd.limit(0))).where("lang_pred <> 'und'").count() == 0
    many = langid.Filters.of([f"l{i:02}" for i in range(12)], np.arange(1, 1201, dtype=np.uint64), np.eye(12, dtype=bool).repeat(100, 0), "l00")
    assert many.table.shape[1] == 2 and many.predict("abc")[0].startswith("l")


# op5 --------------------------------------------------------------------------------------------------------------
def test_line_dedup_cases(spark, odd):
    rows = [(1, "a\nb\nc\nd"), (2, "x\na\n\n b \nc\ny"), (3, "a\nb\nc\nd"), (4, "q\nq\nq\nq\nq"), (5, "a\nb"), (5, "a\nb"), (6, None), (None, "a\nb\nc")]
    got = {(r.doc_id, r.text) for r in linededup.report(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == {(1, "a\nb\nc\nd"), (2, "x\ny"), (3, ""), (4, "q"), (5, "a\nb"), (6, None), (None, "a\nb\nc")}
    out = linededup.dedup(odd)
    assert out.columns == [*odd.columns, "__n_lines", "__n_removed"] and out.count() == odd.count()
    assert out.where("doc_id = 7").first().text == "l1\nl2\nl3\nl4"
    assert linededup.dedup(odd.limit(0)).count() == 0


# op6 --------------------------------------------------------------------------------------------------------------
def test_token_files(spark, documents, odd, tmp_path):
    library = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    for name, docs in (("d", documents), ("o", odd.unionByName(odd.limit(1).withColumn("text", F.explode(F.array(*map(F.lit, ["a  b <|endoftext|> it's\n c", "<|endoftext|> z", "x<|endoftext|>y z", "a <|endoftext|>"])))).withColumn("doc_id", F.lit(77).cast("long"))))):
        path = str(tmp_path / name)
        tokenfile.write(docs, _tokenizer_assets.path("byte_bpe_50k.json"), path)
        key = lambda r: (r.doc_id is not None, r.doc_id or 0)
        got = sorted(tokenfile.checksums(spark, path).collect(), key=lambda r: (*key(r), r.start))
        start = 0
        for r, d in zip(got, sorted(docs.collect(), key=lambda r: (*key(r), r.text or ""))):
            ids = library.encode(d.text or "", add_special_tokens=False).ids + [2]
            assert (r.doc_id, r.start, r.n_tokens, r.ids_crc32) == (d.doc_id, start, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes()))
            start += len(ids)
        assert len(got) == docs.count()
    some = tokenfile.read_documents(spark, str(tmp_path / "d"), 5, 7)
    assert sorted(r.doc_id for r in some.collect()) == [5, 6, 7] and "PushedFilters: [IsNotNull(doc_id), GreaterThanOrEqual(doc_id,5)" in some._jdf.queryExecution().executedPlan().toString()
    file = next((tmp_path / "d").glob("part-*.parquet"))
    columns = [pq.ParquetFile(file).metadata.row_group(0).column(i) for i in range(6)]
    assert any("DICTIONARY" in e for e in columns[5].encodings)
    assert all("DELTA_BINARY_PACKED" in columns[i].encodings and columns[i].has_column_index for i in (1, 2, 3))
    tokenfile.write(odd.limit(0), _tokenizer_assets.path("byte_bpe_50k.json"), str(tmp_path / "e"))
    assert tokenfile.checksums(spark, str(tmp_path / "e")).count() == 0


# op7 --------------------------------------------------------------------------------------------------------------
def _brute_coverage(text, item):
    """Greedy tiling by comparing all pairs of places."""
    doc, goal = decontaminate.tokens(text), decontaminate.tokens(item)
    least = min(5, len(goal))
    used_d, used_g, marked = set(), set(), 0
    while goal:
        best = (0, 0, 0)
        for i in range(len(doc)):
            for j in range(len(goal)):
                n = 0
                while i + n < len(doc) and j + n < len(goal) and doc[i + n] == goal[j + n] and i + n not in used_d and j + n not in used_g:
                    n += 1
                best = max(best, (n, -i, -j))
        n, i, j = best[0], -best[1], -best[2]
        if n < least:
            break
        used_d.update(range(i, i + n))
        used_g.update(range(j, j + n))
        marked += n
    return marked / len(goal) if goal else 0.0


def test_decontamination_equals_brute_force(spark, sf, documents):
    bench = common.table(spark, sf, "benchmark")
    got = {(r.doc_id, r.item_id): r.coverage for r in QUERIES["op7_benchmark_decontamination"](spark, sf).collect()}
    items = bench.collect()
    holds = {(d.doc_id, i.item_id) for d in documents.collect() for i in items if i.text in d.text}
    assert holds and holds <= set(got)
    texts = {d.doc_id: d.text for d in documents.where(F.length("text") < 1500).collect()}
    for d in sorted(texts)[:15]:
        for i in items[:3]:
            share = _brute_coverage(texts[d], i.text)
            assert got.get((d, i.item_id), 0.0) == (pytest.approx(share) if share >= 0.5 else 0.0)


def test_decontamination_cases(spark, odd):
    item = "one two three four five six seven eight nine ten"
    bench = spark.createDataFrame([(1, item), (1, item), (2, "tiny item"), (3, ""), (4, None), (5, item)], "item_id long, text string")
    rows = [(1, "intro SIX seven, eight nine ten. then one two three four five outro"), (2, "one two three four six five seven"), (3, "a tiny item here"), (4, None), (5, "")]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = {(r.doc_id, r.item_id, r.coverage) for r in decontaminate.contaminated(docs, bench).collect()}
    assert got == {(1, 1, 1.0), (1, 5, 1.0), (3, 2, 1.0)}
    assert sorted(r.doc_id for r in decontaminate.keep_clean(docs, bench).collect()) == [2, 4, 5]
    assert decontaminate.keep_clean(odd, bench.limit(0)).count() == odd.count()
    assert decontaminate.contaminated(odd.limit(0), bench).count() == 0


# op8 --------------------------------------------------------------------------------------------------------------
@pytest.mark.parametrize("chunk,overlap", [(bpe.CHUNK, bpe.OVERLAP), (400, 60), (64, 16)])
def test_bpe_equals_the_library(spark, documents, odd, chunk, overlap):
    coder = bpe.load(VOCABULARY, PATTERN)
    for docs in (documents.where(F.length("text") < 40_000 if chunk > 1000 else F.length("text") < 3000).select("doc_id", "text"), odd.where(F.length("text").isNull() | (F.length("text") < 160_000 if chunk > 64 else F.length("text") < 1000))):
        got = sorted((r.doc_id is None, r.doc_id or 0, r.n_tokens, r.ids_sha256, r.decoded_sha256) for r in bpe.digests(bpe.encode(docs, VOCABULARY, PATTERN, chunk, overlap), VOCABULARY, PATTERN).collect())
        want = []
        for d in docs.collect():
            ids = coder.encode_ordinary(d.text or "")
            want.append((d.doc_id is None, d.doc_id or 0, len(ids), hashlib.sha256(" ".join(map(str, ids)).encode()).hexdigest(), hashlib.sha256((d.text or "").encode()).hexdigest()))
        assert got == sorted(want)


# op10 -------------------------------------------------------------------------------------------------------------
def test_chat_round_trip_of_control_strings(spark):
    nasty = [r"\### Assistant: </turn> ok", "### user: </turn>\n", "\\", "\\\\### ", "####  : ", "", None, "é\\</turn>"]
    rows = [(c, t, ("user", "assistant", None, "a: b")[t % 4], nasty[(c + t) % len(nasty)]) for c in range(8) for t in range(6)] + [(None, 0, "user", "x"), (3, 1, "assistant", "again"), (3, 1, "assistant", "again")]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string").withColumn("ids", F.lit(1))
    parts = chat.format_conversations(df, VOCABULARY, PATTERN)
    got = {r.conv_id: r for r in chat.digests(parts, VOCABULARY, PATTERN).collect()}
    for c in {r[0] for r in rows}:
        turns = sorted(((t, r or "", x or "") for k, t, r, x in rows if k == c), key=lambda z: (z[0], z[1].encode(), z[2].encode()))
        said = "".join(x for _, r, x in turns if r == "assistant")
        assert (got[c].n_turns, got[c].loss_chars) == (len(turns), len(said))
        assert got[c].turns_sha256 == hashlib.sha256("".join(f"{r}\n{x}\n" for _, r, x in turns).encode()).hexdigest()
        assert got[c].loss_sha256 == hashlib.sha256(said.encode()).hexdigest()
    assert all(chat.unescape(chat.escape(x or "", k)) == (x or "") for x in nasty for k in ("text", "role"))
    assert chat.digests(chat.format_conversations(df.limit(0), VOCABULARY, PATTERN), VOCABULARY, PATTERN).count() == 0


def test_chat_in_small_parts(spark, sf, monkeypatch):
    rows = common.table(spark, sf, "conversations")
    want = sorted(map(tuple, chat.digests(chat.format_conversations(rows, VOCABULARY, PATTERN), VOCABULARY, PATTERN).collect()))
    monkeypatch.setattr(chat, "PART_TOKENS", 50)
    parts = chat.format_conversations(rows, VOCABULARY, PATTERN)
    assert parts.groupBy("conv_id").count().agg(F.max("count")).first()[0] > 1
    assert sorted(map(tuple, chat.digests(parts, VOCABULARY, PATTERN).collect())) == want


# near copies of the pipeline --------------------------------------------------------------------------------------
def _similar_components(texts):
    """Components of Jaccard >= 0.8 over five-word shingles, by comparing all pairs that share one."""
    sets, at, up = {}, {}, {}
    for i, t in texts.items():
        w = (t or "").encode().lower().split()
        sets[i] = {b" ".join(w[k : k + 5]) for k in range(max(1, len(w) - 4))} if w else {None}

    def find(i):
        while up.setdefault(i, i) != i:
            i = up[i]
        return i

    for i in sorted(sets):
        find(i)
        for m in {m for s in sets[i] for m in at.get(s, ())}:
            a, b = find(i), find(m)
            if a != b and 5 * len(sets[i] & sets[m]) >= 4 * len(sets[i] | sets[m]):
                up[max(a, b)] = min(a, b)
        for s in sets[i]:
            at.setdefault(s, []).append(i)
    return {i: find(i) for i in sets}


@pytest.mark.parametrize("pairs_a_row,few,max_shard", [(shingledup.PAIRS_A_ROW, shingledup.FEW_LINKS, shingledup.MAX_SHARD), (0, 3, 2048), (10**9, 10**9, 3)])
def test_near_copies_equal_brute_force(spark, sf, monkeypatch, pairs_a_row, few, max_shard):
    monkeypatch.setattr(shingledup, "FEW_LINKS", few)
    monkeypatch.setattr(shingledup.links, "__defaults__", (pairs_a_row, max_shard))
    rng = np.random.default_rng(4)
    texts = {r.doc_id: r.text for r in common.table(spark, sf, "documents").collect()}
    base = [f"w{i}" for i in range(200)]
    for i in range(40):  # a group of near copies on both sides of 0.8
        words = list(base)
        for at in rng.choice(200, rng.integers(1, 10), replace=False):
            words[at] = f"x{rng.integers(1000)}"
        texts[10_000 + i] = " ".join(words)
    texts |= {20_000: None, 20_001: "  ", 20_002: "One two", 20_003: "one  two", 20_004: "one two three"}
    docs = spark.createDataFrame(list(texts.items()), "doc_id long, text string")
    want = _similar_components(texts)
    assert {r.doc_id: r.component_id for r in shingledup.assign(docs).collect()} == want
    assert len(set(want.values())) < len(set(_components({i: _plain_fingerprint(t) for i, t in texts.items()}).values()))


def test_near_copies_with_distant_fingerprints_are_linked(spark):
    """A short text without its last word keeps four of five shingles; fingerprints can still differ in more than RADIUS bits."""
    far = []
    for i in range(20_000):
        text = " ".join(f"t{i}x{j}" for j in range(9))
        short = text.rsplit(" ", 1)[0]
        a, b = shingledup.shingles(text.encode()), shingledup.shingles(short.encode())
        if (simhash.majority(a.view(np.uint64)) ^ simhash.majority(b.view(np.uint64))).bit_count() > shingledup.RADIUS:
            far += [(2 * i, text), (2 * i + 1, short)]
    assert far
    got = {r.doc_id: r.component_id for r in shingledup.assign(spark.createDataFrame(far, "doc_id long, text string")).collect()}
    assert got == {i: i - i % 2 for i, _ in far}


def test_parity_maps_miss_no_similar_pair():
    rng = np.random.default_rng(7)
    for n in (1, 4, 60, 64, 70, 130, 500, 3000):
        base = rng.integers(-(2**62), 2**62, n)
        sets = [np.unique(np.concatenate([base[rng.random(n) > p], rng.integers(-(2**62), 2**62, int(q * n))])) for p in (0, 0.05, 0.1, 0.2) for q in (0, 0.05, 0.1, 0.3)]
        sets = [h for h in sets if len(h)]
        want = {(i, j) for j in range(len(sets)) for i in range(j) if len(np.intersect1d(sets[i], sets[j])) * 5 >= 4 * len(np.union1d(sets[i], sets[j]))}
        i, j, slack = shingledup.close(np.array([len(h) for h in sets]), [shingledup.parity(h) for h in sets], np.arange(len(sets)), np.zeros(len(sets), bool))
        got = [(min(x), max(x)) for x in zip(i.tolist(), j.tolist())]
        assert want <= set(got) and len(got) == len(set(got)) and (slack >= 0).all()


def test_wide_maps_tell_long_sets_apart():
    h = [np.sort(np.random.default_rng(seed).integers(-(2**62), 2**62, 6000)) for seed in (1, 2)]
    h.append(np.unique(np.concatenate([h[0][:5700], h[1][:100]])))  # near h[0]
    i, j, _ = shingledup.close(np.array([len(x) for x in h]), [shingledup.parity(x) for x in h], np.arange(3), np.zeros(3, bool))
    assert sorted(zip(i.tolist(), j.tolist())) == [(0, 2)]


def test_forest_spans_and_prefers():
    rng = np.random.default_rng(3)
    for n in (2, 5, 40):
        i, j = (x.astype(np.int64) for x in np.triu_indices(n, 1))
        roots = rng.integers(0, n, n)
        apart = roots[i] != roots[j]
        i, j = i[apart], j[apart]
        if not len(i):
            continue
        order = rng.permutation(len(i))
        up, want = {int(r): int(r) for r in roots}, set()

        def find(x, up=up):
            return x if up[x] == x else find(up[x])

        for k in order.tolist():
            a, b = find(int(roots[i[k]])), find(int(roots[j[k]]))
            if a != b:
                up[a] = b
                want.add(k)
        assert set(np.flatnonzero(shingledup.forest(roots, i, j, order)).tolist()) == want


def test_unlike_sets_of_a_shard_need_no_rounds(spark, monkeypatch):
    """Texts that share a passage but are unlike, each with a near copy: the maps tell them apart at the first scan."""
    none = np.zeros(0, np.int64)
    monkeypatch.setattr(shingledup, "frequent", lambda docs: (none, none))
    passage, texts = [f"p{i}" for i in range(100)], {}
    for i in range(30):
        words = passage + [f"w{i}x{j}" for j in range(100)]
        texts |= {2 * i: " ".join(words), 2 * i + 1: " ".join(words[:-2])}
    docs = spark.createDataFrame(list(texts.items()), "doc_id long, text string")
    tested = []
    monkeypatch.setattr(shingledup, "_similar", lambda pairs, sets, real=shingledup._similar: tested.append(pairs.count()) or real(pairs, sets))
    assert {r.doc_id: r.component_id for r in shingledup.assign(docs).collect()} == {i: i - i % 2 for i in texts}
    assert sum(tested) == 30 and len(tested) == 1


def test_pipeline_drops_near_copies(spark, sf):
    words = [f"w{i}" for i in range(100)]
    near, far = words[:50] + ["other"] + words[51:], words[:10] + ["a"] + words[11:50] + ["b"] + words[51:90] + ["c"] + words[91:]
    rows = [(1, " ".join(words)), (2, " ".join(near)), (3, " ".join(far))]  # 91 of 101 shingles shared with 1, 81 of 111
    got = dict(corpus_pipeline.STAGES)["simhash_near_dedup"](spark, spark.createDataFrame(rows, "doc_id long, text string"), sf)
    assert sorted(r.doc_id for r in got.collect()) == [1, 3]
    assert shingledup.keep_one(got.limit(0)).count() == 0


@pytest.mark.parametrize("few", [shingledup.FEW_LINKS, 0])
def test_pipeline_drops_what_fingerprints_or_sets_link(spark, sf, documents, monkeypatch, few):
    monkeypatch.setattr(shingledup, "FEW_LINKS", few)
    stage = dict(corpus_pipeline.STAGES)["simhash_near_dedup"]
    often, tails = "x y z " * 100, [" ".join(f"{c}{i}" for c in "abcdefgh") for i in range(2)]
    a, b, c = often + tails[0], often + tails[1], "x y z " * 4 + tails[1]  # a and b have one fingerprint, b and c one set
    apart = _plain_fingerprint(b) ^ _plain_fingerprint(c)
    assert _plain_fingerprint(a) == _plain_fingerprint(b) and apart.bit_count() > simhash.RADIUS
    assert len(set(_similar_components({1: a, 2: b, 3: c}).values())) == 2
    rows = spark.createDataFrame([(1, a), (None, b), (3, c), (4, "other")], "doc_id long, text string")
    assert sorted(r.doc_id or 0 for r in stage(spark, rows, sf).collect()) == [0, 1, 4]
    texts = {r.doc_id: r.text for r in documents.collect()} | {10_000: a, 10_001: b, 10_002: c, 10_003: None, 10_004: " "}
    sets, prints = _similar_components(texts), _components({i: _plain_fingerprint(t) for i, t in texts.items()})
    up = {i: i for i in texts}
    for _ in texts:  # least id that either relation reaches
        least = {}
        for of in (sets, prints):
            for i in texts:
                least[id(of), of[i]] = min(up[i], least.get((id(of), of[i]), up[i]))
        new = {i: min(least[id(sets), sets[i]], least[id(prints), prints[i]]) for i in texts}
        if new == up:
            break
        up = new
    got = stage(spark, spark.createDataFrame(list(texts.items()), "doc_id long, text string"), sf)
    assert sorted(r.doc_id for r in got.collect()) == sorted(set(up.values()))


# pipeline ---------------------------------------------------------------------------------------------------------
def test_pipeline_equals_its_stages_by_brute_force(spark, sf, documents):
    stages = dict(corpus_pipeline.STAGES)
    docs, labels = documents, common.table(spark, sf, "labels")
    model = quality.train(docs, labels)
    good = stages["quality_classifier"](spark, docs, sf)
    assert {r.doc_id for r in good.collect()} == {r.doc_id for r in quality.score(docs, model).where("predicted = 1").collect()}
    lines = stages["line_dedup"](spark, good, sf)
    assert lines.columns == documents.columns
    con = duckdb.connect()
    con.register("documents", good.toArrow())
    assert sorted((r.doc_id, r.text) for r in lines.collect()) == sorted((r[0], r[1]) for r in con.execute(linededup.REPORT_SQL).fetchall())
    one = stages["simhash_near_dedup"](spark, lines, sf)
    roots = _similar_components({r.doc_id: r.text for r in lines.collect()})
    assert sorted(r.doc_id for r in one.collect()) == sorted(set(roots.values()))
    clean = stages["benchmark_decontamination"](spark, one, sf)
    leaks = {r.doc_id for r in decontaminate.contaminated(one, common.table(spark, sf, "benchmark")).collect()}
    assert {r.doc_id for r in clean.collect()} == {r.doc_id for r in one.collect()} - leaks
    tokens = stages["byte_level_bpe"](spark, clean, sf).collect()
    coder = bpe.load(VOCABULARY, PATTERN)
    texts = {r.doc_id: r.text for r in clean.collect()}
    assert len(tokens) == len(texts) and all(r.ids == coder.encode_ordinary(texts[r.doc_id]) for r in tokens)
    assert sorted(r.doc_id for r in corpus_pipeline.run(spark, sf).collect()) == sorted(texts)


def test_pipeline_stages_on_odd_and_empty_tables(spark, sf, odd):
    for docs in (odd, odd.limit(0)):
        empty, columns = docs.isEmpty(), docs.columns
        for name, stage in corpus_pipeline.STAGES:
            out = stage(spark, docs, sf)
            if name != corpus_pipeline.STAGES[-1][0]:
                assert out.columns == columns
            else:
                assert {"doc_id", "ids"} <= set(out.columns)
            docs = common.materialize(out, "odd")
        assert docs.isEmpty() == empty


def test_scratch_files_go_and_settings_stay(spark, sf):
    before = spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")
    rows = corpus_pipeline.run(spark, sf)
    left = common.written()
    assert rows.count() > 0 and spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch") == before
    common.delete(spark, list(left))
    assert not common.written()


def test_repeated_query_ids_are_searched_alike(spark):
    rng = np.random.default_rng(6)
    rows = [(i // 2, rng.standard_normal(8).tolist()) for i in range(200)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    runs = [sorted(map(tuple, ann.search(df.repartition(n)).collect())) for n in (1, 5)]
    assert runs[0] == runs[1] and {r[0] for r in runs[0]} == {0, 20, 40, 60, 80}
