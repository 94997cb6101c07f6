"""Nulls in any column, empty and very long texts, ties and repeated rows, empty tables, clashing extra columns."""

from __future__ import annotations

import tracemalloc

import numpy as np
import pytest
from pyspark.sql import functions as F

from ballast.llm import embedding_dedup, html_text, katz, minhash_dedup, mixing, packing, quality_model, quality_rules, token_files, url_filter
from ballast.llm.queries import URL_RULES

LONG = "the word of a very long text " * 20_000
BASE = "the cat and the dog of this house were in that old town with it for one more day than we had planned to stay there by the sea "
ROWS = [
    (1, None, "en", "a", 0),
    (2, "", None, None, None),
    (3, " \n\t ", "en", "b", 3),
    (4, LONG, "xx", "a", 1),
    (5, BASE * 3, "en", "a", 2),
    (6, BASE * 3, "en", "a", 2),
    (6, BASE * 3, "en", "a", 2),
    (None, "one two", "de", None, 4),
    (None, None, None, None, None),
    (9, "trailing  spaces \n and <|endoftext|> É ", "fr", "c", 5),
]


@pytest.fixture(scope="module")
def docs(spark):
    df = spark.createDataFrame(ROWS, "doc_id long, text string, lang string, source string, n_chars long")
    # names that the operators use inside
    for c in ("row", "t", "w", "g", "size", "rank", "ids", "score", "kept", "piece", "component_id", "copies", "bucket", "hash", "train"):
        df = df.withColumn(c, F.lit(7))
    return df


@pytest.fixture(scope="module")
def none(docs):
    return docs.filter("false")


def test_quality_rules(docs, none):
    got = quality_rules.judge(docs).select("row.doc_id", "n_words", "base_failed", "kept").collect()
    assert len(got) == len(ROWS)
    assert all(not r["kept"] and r["n_words"] == 0 for r in got if r["doc_id"] in (1, 2, 3))
    assert quality_rules.judge(none).count() == 0
    assert set(quality_rules.judge(docs).select("row.*").columns) == set(docs.columns)


def test_classifier(spark, docs, none):
    labels = spark.createDataFrame([(5, 1), (6, 1), (4, 0), (None, 0), (9, None)], "doc_id long, quality int")
    model = quality_model.train(docs, labels)
    got = quality_model.scored(docs, model).select("row.doc_id", "score").collect()
    assert len(got) == len(ROWS) and all(0 <= r["score"] <= 1 for r in got)
    one = [r["score"] for r in got if r["doc_id"] in (5, 6)]
    assert len(set(one)) == 1 and one[0] > next(r["score"] for r in got if r["doc_id"] == 4)
    assert quality_model.scored(none, quality_model.train(docs, labels.filter("false"))).count() == 0
    flat = quality_model.train(docs, labels.filter("quality = 1"))
    assert quality_model.scored(docs, flat).select("score").distinct().count() == 1


def test_classifier_learns_from_a_bounded_sample(spark, monkeypatch):
    seen, learn = [], quality_model.learn
    monkeypatch.setattr(quality_model, "learn", lambda rows, labels, fit: seen.append((len(rows), sum(map(len, rows)))) or learn(rows, labels, fit))
    docs = spark.range(12).selectExpr("id as doc_id", "concat('w', id, ' some text') as text")
    labels = spark.range(12).selectExpr("id as doc_id", "int(id % 2) as quality")
    often = lambda df: df.crossJoin(spark.range(30)).select(*df.columns)
    # repeated rows and labels teach once
    one, many = quality_model.train(docs, labels), quality_model.train(often(docs), often(labels))
    assert (one.weights == many.weights).all() and (one.bias, one.slope, one.shift) == (many.bias, many.slope, many.shift)
    # an id with more texts than a class may have rows
    texts = spark.range(40).selectExpr("id % 2 as doc_id", "concat('w', id) as text")
    quality_model.train(texts, labels, quality_model.Fit(rows=5))
    # long texts
    quality_model.train(docs.selectExpr("doc_id", "repeat(concat(text, ' '), 1000) as text"), labels, quality_model.Fit(size=60_000))
    assert [n for n, _ in seen] == [12, 12, 10, 4]


def test_minhash(docs, none):
    got = minhash_dedup.deduplicated(docs).collect()
    assert len(got) == len(ROWS)
    by = {r["doc_id"]: r for r in got}
    assert by[6]["component_id"] == 5 and not by[6]["kept"]
    assert all(by[i]["n_shingles"] == 0 and by[i]["kept"] for i in (1, 2, 3))
    assert sum(r["doc_id"] is None and r["kept"] for r in got) == 2
    assert minhash_dedup.deduplicated(none).count() == 0
    rest = minhash_dedup.without_copies(docs)
    assert rest.columns == docs.columns and rest.count() == len(ROWS) - 2


def test_mixing(docs, none):
    got = mixing.mix_copies(docs).collect()
    assert len(got) == len(ROWS) and all(0 <= r["copies"] <= 3 for r in got)
    assert {r["size"] for r in got if r["doc_id"] in (1, 2, 3)} == {0}
    assert mixing.mixed(docs).columns == docs.columns
    assert mixing.mix_copies(none).count() == 0 and mixing.mixed(none).count() == 0


def test_packing(docs, none):
    got = packing.pack(docs, capacity=64, keep=["doc_id"]).select("row.doc_id", "piece", "start", "length", "sequence_id", "offset").collect()
    assert sum(r["doc_id"] is None for r in got) == 2  # two short documents of null id, a piece each
    assert sorted(r["length"] for r in got if r["doc_id"] in (1, 2)) == [1, 1]
    seen: dict[int, list] = {}
    for r in got:
        seen.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    for spans in seen.values():
        at = 0
        for offset, length in sorted(spans):
            assert offset == at
            at += length
        assert at <= 64
    assert packing.pack(none).count() == 0
    assert "doc_piece" in packing.packed_columns(docs, keep=docs.columns).columns


def test_token_files(docs, none):
    back = token_files.read(token_files.write(docs)).orderBy("start").collect()
    assert len(back) == len(ROWS)
    assert [r["doc_id"] for r in back][:2] == [None, None]
    at = 0
    for r in back:
        assert r["start"] == at
        at += len(r["ids"]) // 4
    assert token_files.read(token_files.write(none)).count() == 0


def test_katz(docs, none):
    got = katz.scored(katz.fit(docs, F.lit(True))).collect()
    assert len(got) == len(ROWS)
    assert all(r["n_tokens"] == 1 for r in got if r["doc_id"] in (1, 2, 3))
    assert all(r["score"] <= 0 and r["score"] == r["score"] for r in got)
    assert katz.scored(katz.fit(none, F.lit(True))).count() == 0
    untaught = katz.scored(katz.fit(docs, F.lit(False))).collect()
    assert all(r["n_known"] == 0 and r["score"] <= 0 for r in untaught)
    higher = katz.scored(katz.fit(docs, F.lit(True), katz.Katz(order=3, chunk=50))).collect()
    assert len(higher) == len(ROWS)


def test_embeddings(spark):
    v = [1.0, 0.0, 0.0]
    rows = [(1, v), (2, v), (3, None), (4, [0.0, 0.0, 0.0]), (5, [1.0, None, 0.0]), (6, [float("nan"), 1.0, 0.0]), (7, [1.0, 0.01, 0.0]), (8, [0.0, 1.0]), (9, []), (10, [float("inf"), 0.0, 0.0]), (11, [-1.0, 0.0, 0.0])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>").withColumn("cell", F.lit(1))
    by = {r["vec_id"]: (r["n_links"], r["component_id"], r["kept"]) for r in embedding_dedup.deduplicated(df).collect()}
    assert by[1] == (2, 1, True) and by[2] == (2, 1, False) and by[7] == (2, 1, False)
    assert all(by[i] == (0, i, True) for i in (3, 4, 5, 6, 8, 9, 10, 11))
    assert embedding_dedup.deduplicated(df.filter("false")).count() == 0


def test_urls(spark):
    rows = [(1, None), (2, ""), (3, "no scheme"), (4, "http://A.Example.com/en/x?q#f"), (5, "https://www.example.com/en/y"), (6, "x://b.net/es/1"), (7, "x://b.net/it/1"), (8, "x://shop.org" + "/p" * 5000), (8, "x://shop.org"), (None, "http://com/")]
    df = spark.createDataFrame(rows, "page_id long, url string").withColumn("host", F.lit("clash")).withColumn("rule", F.lit(1))
    got = {r["page_id"]: r for r in url_filter.judge_urls(df, url_filter.Rules.parse(URL_RULES)).select("row.page_id", "host", "path", "rule", "verdict").collect()}
    assert (got[4]["host"], got[4]["path"], got[4]["rule"], got[4]["verdict"]) == ("a.example.com", "/en/x", "example.com/en/", "block")
    assert (got[5]["rule"], got[5]["verdict"]) == ("www.example.com/en/", "allow")
    assert got[6]["rule"] == "net/es/" and got[7]["rule"] is None and got[None]["rule"] == "com/"
    assert all(got[i]["host"] == "" and got[i]["verdict"] in ("allow", "block") for i in (1, 2, 3))
    assert url_filter.judge_urls(df.filter("false"), url_filter.Rules.parse(URL_RULES)).count() == 0
    unruled = url_filter.judge_urls(df, url_filter.Rules.parse(["allow nowhere/"])).select("verdict").distinct().collect()
    assert [r["verdict"] for r in unruled] == ["allow"]


def test_html(spark):
    page = "<html><head><title>t</title><style>p{}</style></head><body><nav><a href=/a>menu</a></nav><div class='cookie-notice'>we use cookies</div><article><h1>Head &amp; line</h1><p>First   para\n graph.<p>Second <b>bold</b> one<br>here.</p><ul><li>item one</li><li>item two</li></ul><form><label>mail</label></form></article><aside>side</aside><div id=comments><p>nice post, thanks a lot for writing all of this down</p></div><footer>foot</footer></body></html>"
    want = "Head & line\nFirst para graph.\nSecond bold one here.\nitem one\nitem two"
    assert html_text.main_text(page) == want
    df = spark.createDataFrame([(1, page), (2, None), (3, ""), (3, ""), (4, "<p>open"), (5, "<div>" * 2000 + "deep")], "page_id long, html string").withColumn("text", F.lit("clash"))
    got = {r["page_id"]: r["text"] for r in html_text.extracted(df).select("row.page_id", "text").collect()}
    assert got == {1: want, 2: "", 3: "", 4: "open", 5: "deep"}
    assert html_text.extracted(df.filter("false")).count() == 0


def test_html_keeps_all_of_the_region():
    long = "".join(f"<p>{'a long paragraph of the body ' * 8}{k}</p>" for k in range(12))
    lines = [f"{'a long paragraph of the body ' * 8}{k}" for k in range(12)]
    nav = "<nav><a href=/a>menu</a></nav>"
    plain = f"<body>{nav}<div class=content><h1>Title</h1><div class=body>{long}</div><div><p>Short.</p><ul><li>item</li></ul></div></div></body>"
    assert html_text.main_text(plain).split("\n") == ["Title", *lines, "Short.", "item"]
    nested = f"<body>{nav}<main><h1>Title</h1><article>{long}</article><p>Short.</p></main></body>"
    assert html_text.main_text(nested).split("\n") == ["Title", *lines, "Short."]
    several = f"<body>{nav}<article>{long}</article><article><h2>Other</h2><p>Short.</p></article></body>"
    assert html_text.main_text(several).split("\n") == [*lines, "Other", "Short."]


def test_html_without_articles():
    """Where no article is declared, the clusters find the region, and lists of links beside it stay out."""
    long = "".join(f"<p>{'a long paragraph of the body ' * 8}{k}</p>" for k in range(12))
    lines = [f"{'a long paragraph of the body ' * 8}{k}" for k in range(12)]
    links = "<div class=left>" + "".join(f"<div><a href=/{k}>Link number {k}</a></div>" for k in range(30)) + "</div>"
    page = f"<body>{links}<div id=wrap><h1>Title</h1><div>{long}</div><p>Short end.</p></div>{links}<form><input><label>Mail</label></form></body>"
    assert html_text.main_text(page).split("\n") == ["Title", *lines, "Short end."]
    inner = "<body><article><header><h1>Title</h1></header>" + long + "<section id=comments><p>Nice post.</p></section></article><header>Site</header></body>"
    assert html_text.main_text(inner).split("\n") == ["Title", *lines]


@pytest.mark.parametrize("page", ["<b><i>x ", "<div>x", "<ul><li>x", "<p><b>y", "</div></p>x", "<a href=x>y", "<a ", "<!x", "<a b='x"])
def test_html_takes_linear_time(page):
    import time

    def seconds(size: int) -> float:
        began = time.process_time()
        html_text.main_text(page * (size // len(page)))
        return time.process_time() - began

    few, many = seconds(50_000), seconds(1_000_000)
    assert many < 60 * max(few, 0.05)


def test_packed_names_do_not_clash(spark):
    df = spark.createDataFrame([(1, "some text", 1, 2, 3)], "doc_id long, text string, piece int, doc_piece int, IDS int")
    names = packing.packed_columns(df).columns
    assert len({x.lower() for x in names}) == len(names) and {"piece", "ids", "sequence_id", "offset"} <= set(names)


def test_shared_folder_is_asked_for():
    from types import SimpleNamespace

    from ballast.llm import common

    context = SimpleNamespace(master="spark://somewhere:7077", getCheckpointDir=lambda: None)
    with pytest.raises(ValueError, match="spark.checkpoint.dir"):
        common.work_dir(SimpleNamespace(conf=SimpleNamespace(get=lambda *_: None), sparkContext=context))


def test_pipeline_stages(spark, docs, none, tmp_path):
    """Nulls, empty and very long texts, repeated rows, clashing names and no rows at all, through every stage on its own."""
    import corpus_pipeline

    folder = str(tmp_path)
    docs.select("doc_id", "text", "lang", "source", "n_chars").write.parquet(f"{folder}/documents.parquet")
    spark.createDataFrame([(5, 1, 0), (4, 0, 0), (None, 0, 0), (9, None, 0)], "doc_id long, quality int, toxic int").write.parquet(f"{folder}/labels.parquet")
    clash = docs.withColumns({"doc_piece": F.lit(1), "length": F.lit("x")})
    for k, (_, stage) in enumerate(corpus_pipeline.STAGES):
        out = stage(spark, clash, folder)
        assert len(set(map(str.lower, out.columns))) == len(out.columns)
        out.write.parquet(f"{folder}/out-{k}")
        back = spark.read.parquet(f"{folder}/out-{k}")
        if k < 4:
            assert back.columns == clash.columns and back.count() <= 3 * len(ROWS)
        else:
            assert back.filter("piece = 0").count() == len(ROWS)
        assert stage(spark, none, folder).count() == 0
    kept = {r["doc_id"] for r in spark.read.parquet(f"{folder}/out-2").collect()}
    assert kept == {1, 2, 3, 4, 5, 9, None}


def test_release(spark):
    from ballast.llm import common

    df = common.stored(spark.range(5), "probe")
    assert df.count() == 5 and common.release(spark) >= 1 and common.release(spark) == 0


def test_katz_memory():
    """What a chunk's work holds at once: an executor's workers each have a chunk in hand."""
    n, docs, rng = 200_000, 1000, np.random.default_rng(1)
    control, data = token_files.encode_ranks((rng.zipf(1.3, n) % 20_000).astype(np.uint32))
    words = rng.integers(0, 1 << 63, 20_000).astype("<u8")
    row = {"words": words.tobytes(), "control": control, "data": data, "lengths": [n // docs] * docs, "trains": [True] * docs, "doc_ids": list(range(docs))}
    tracemalloc.start()
    keys, (counts,) = katz._ask_counts(2)(katz.Chunk(row), None)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert counts.sum() == n and (keys[1:] > keys[:-1]).all()
    assert peak < 50 * n


def test_stored_frees(spark, monkeypatch):
    """What a stored table's making left on the driver goes before the next one is made."""
    from ballast.llm import common

    calls = []
    monkeypatch.setattr(common, "freed", calls.append)
    assert common.stored(spark.range(5), "five").count() == 5
    assert calls == [spark]
