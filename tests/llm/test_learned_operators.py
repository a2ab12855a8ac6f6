"""Learned and heuristic operators: accuracy on planted cases, and their edges."""

import random

import pyarrow as pa
import pytest

import corpus_pipeline
from tests.llm.helpers import corpus, documents, sentence, words
from topgrove.llm import op1_toxicity as op1
from topgrove.llm import op3_benchmark_decontamination as op3
from topgrove.llm import op7_quality_classifier as op7
from topgrove.llm import op10_html_extraction as op10
from topgrove.llm import registry
from topgrove.llm.labelled import HELD_OUT, held_out


@pytest.fixture(scope="module")
def labelled(spark):
    r = random.Random(2)
    vocabulary = ["the", "of", "and"] * 5 + ["".join(r.choice("abcdefghilmnorstu") for _ in range(r.randint(2, 7))) for _ in range(300)]
    docs, labels = [(10_001, None), (10_002, ""), (10_003, " ")], []
    for i in range(700):
        toxic, good = i % 5 == 0, i % 7 != 0
        lines = [sentence(r, 12, vocabulary) for _ in range(6)]
        if toxic:
            lines[r.randrange(6)] = "You vile grubber, a blocky grubber you are."
        text = "\n".join(lines)
        if not good:
            text = " ".join(w.upper() + "###" for w in text.split())
        docs.append((i, text))
        labels.append((i, int(good), int(toxic)))
    labels += [(None, 1, 1), (5, None, None), (0, 0, 1)]
    return documents(spark, docs).cache(), spark.createDataFrame(labels, "doc_id long, quality int, toxic int").cache(), {x[0]: x for x in labels if x[0] and x[0] != 5}


def accuracy(rows, truth, at, column):
    known = [(r, truth[r["doc_id"]]) for r in rows if r["held_out"] and r["doc_id"] in truth]
    return sum((r["score"] >= at) == bool(t[column]) for r, t in known) / len(known)


def test_toxicity(labelled):
    docs, labels, truth = labelled
    model = op1.train_toxicity(docs, labels)
    rows = held_out(op1.score_toxicity(docs, model)).collect()
    assert len(rows) == 703 and accuracy(rows, truth, 0.3, 2) > 0.97
    hits = [r for r in rows if r["held_out"] and r["doc_id"] in truth and truth[r["doc_id"]][2] and r["doc_id"] % 7]
    assert sum("grubber" in (r["worst_sentence"] or "") for r in hits) >= 0.95 * len(hits)
    assert all(r["score"] == 0 for r in rows if r["doc_id"] > 10_000)
    assert op1.score_toxicity(docs.limit(0), model).count() == 0
    assert max(r["score"] for r in op1.score_toxicity(docs, op1.train_toxicity(docs, labels.limit(0))).collect()) < 0.01


def test_quality(labelled):
    docs, labels, truth = labelled
    model = op7.train_quality(docs, labels)
    rows = held_out(op7.score_quality(docs, model)).collect()
    assert len(rows) == 703 and accuracy(rows, truth, 0.7, 1) > 0.97
    assert all(0 <= r["score"] <= 1 for r in rows)
    kept = op7.keep_good(docs, model)
    assert kept.columns == docs.columns and {r["doc_id"] for r in kept.collect()} == {r["doc_id"] for r in rows if r["score"] >= op7.THRESHOLD}
    assert op7.score_quality(docs, op7.train_quality(docs, labels.limit(0))).first()["score"] == 0.5
    assert op7.score_quality(docs.limit(0), model).count() == 0


def test_held_out_rows_are_not_learned_from(labelled):
    import zlib

    from topgrove.llm.labelled import training_sample

    docs, labels, _ = labelled
    assert all(zlib.crc32(str(r["doc_id"]).encode()) % 4 != HELD_OUT for r in training_sample(docs, labels, "toxic", 10_000).collect())
    assert training_sample(docs, labels, "toxic", 50).count() == 50


def test_decontamination(spark):
    r = random.Random(6)
    common = ["the", "of", "and", "in"] * 5
    rare = ["".join(r.choice("bcdfgklmnprst") for _ in range(6)) for _ in range(3000)]
    items = [(i, " ".join(r.choice(common) if r.random() < 0.4 else r.choice(rare) for _ in range(40)) + ".") for i in range(20)] + [(90, None), (91, ""), (None, "x")]
    docs, want = [(900, None), (901, "")], set()
    for i in range(200):
        w = [r.choice(common) if r.random() < 0.4 else r.choice(rare) for _ in range(150)]
        if i % 10 == 0:  # whole
            item, w[60:60] = i // 10 % 20, items[i // 10 % 20][1].split()
            want.add((i, item))
        if i % 10 == 5:  # every seventh word changed
            item = i // 10 % 20
            w[30:30] = [x if k % 7 else r.choice(rare) for k, x in enumerate(items[item][1].split())]
            want.add((i, item))
        docs.append((i, " ".join(w)))
    bench = spark.createDataFrame(items, "item_id long, text string")
    found = {(x["doc_id"], x["item_id"]) for x in op3.leaks(documents(spark, docs), bench).collect()}
    assert found == want
    assert op3.leaks(documents(spark, docs).limit(0), bench).count() == 0
    assert op3.leaks(documents(spark, docs), bench.limit(0)).count() == 0


def test_common_subsequence():
    r = random.Random(9)

    def plain(a, b):
        best = [[0] * (len(b) + 1) for _ in range(len(a) + 1)]
        for i, x in enumerate(a):
            for j, y in enumerate(b):
                best[i + 1][j + 1] = best[i][j] + 1 if x == y else max(best[i][j + 1], best[i + 1][j])
        return best[-1][-1]

    for _ in range(200):
        a, b = ([r.randrange(5) for _ in range(r.randrange(1, 20))] for _ in range(2))
        assert op3.common_subsequence(a, b)[0] == plain(a, b)


def test_min_cut_is_minimal():
    r = random.Random(1)
    for _ in range(100):
        n = r.randrange(1, 8)
        costs = [r.uniform(-3, 3) for _ in range(n)]
        edges = [(i, j, r.uniform(0, 2)) for i in range(n) for j in range(i) if r.random() < 0.5]

        def cost(side, costs=costs, edges=edges):
            return sum(-c if not s and c < 0 else c if not s else 0 for c, s in zip(costs, side, strict=True) if c > 0 and not s) + sum(-c for c, s in zip(costs, side, strict=True) if c < 0 and s) + sum(w for i, j, w in edges if side[i] != side[j])

        best = min(cost([bool(m >> i & 1) for i in range(n)]) for m in range(2**n))
        assert abs(cost(op10.min_cut(costs, edges)) - best) < 1e-9


PAGE = """<!DOCTYPE html><html><head><title>T</title><style>p{x:"</p>"}</style><script>var a="</div><p>no</p>";</script></head><body>
<nav><ul><li><a href=/a>Home</a></li></ul></nav><header><p>Site slogan for everybody who reads it.</p></header>
<div class="cookie-notice"><p>We use cookies on this site and would like you to accept all of them now.</p></div>
<article><h1>A &amp; B &eacute;</h1><p>First <b>bold</b>  text
over lines.<br>More.<p>Second paragraph without an end<p>Short.</p><ul><li>point one<li>point two</ul><pre>  a
 b </pre></article>
<aside><p>Other things that you could read here, with a long long text.</p></aside><div id="comments"><p>Great post, I liked it a lot, thank you.</p></div>
<form><p>Your mail</p><input></form><footer>&copy; somebody</footer>"""


def test_extraction(spark):
    want = "A & B é\n\nFirst bold text over lines. More.\n\nSecond paragraph without an end\n\nShort.\n\npoint one\n\npoint two\n\na b"
    assert op10.main_text(PAGE) == want
    rows = [(1, "u", PAGE), (2, None, None), (3, "v", ""), (4, "w", "<nav>x</nav>"), (5, "x", "<p"), (1, "u", PAGE)]
    found = op10.extract_pages(spark.createDataFrame([(*x, 0) for x in rows], "page_id long, url string, html string, text int")).collect()
    assert [(r["page_id"], r["url"], r["n_chars"]) for r in found if r["page_id"] in (1, 2, 3, 4)] == [(1, "u", len(want)), (2, None, 0), (3, "v", 0), (4, "w", 0), (1, "u", len(want))]
    assert op10.main_text("<div>" * 3000 + "deep" + "</div>" * 3000) is not None


def test_pipeline(spark, labelled, tmp_path):
    docs, labels, _ = labelled
    docs = docs.select("doc_id", "text", "lang", "source", "n_chars").union(documents(spark, [(i + 20_000, t) for i, t in corpus()]).select("doc_id", "text", "lang", "source", "n_chars"))
    docs.write.parquet(str(tmp_path / "documents.parquet"))
    labels.write.parquet(str(tmp_path / "labels.parquet"))
    spark.createDataFrame([(1, "zzz yyy xxx www vvv uuu ttt sss rrr qqq")], "item_id long, text string").write.parquet(str(tmp_path / "benchmark.parquet"))
    rows, sizes = spark.read.parquet(str(tmp_path / "documents.parquet")), []
    for k, (_, stage) in enumerate(corpus_pipeline.STAGES):
        rows.select("*").write.parquet(str(tmp_path / f"in{k}"))
        rows = stage(spark, spark.read.parquet(str(tmp_path / f"in{k}")), str(tmp_path))
        if k < 4:
            assert rows.columns == docs.columns
        sizes.append(rows.count())
    assert sizes[0] >= sizes[1] >= sizes[2] >= sizes[3] > 100
    assert sizes[1] < sizes[0]


def test_registry():
    assert sorted(int(n[2:].split("_")[0]) for n in registry.queries()) == list(range(1, 11))
    assert set(registry.oracle_sql()) <= set(registry.queries())
    assert words("a b\xa0c") == ["a", "b\xa0c"]
    assert op7.fit(pa.array([], pa.string()), __import__("numpy").zeros(0)).temperature == 1.0
