import zlib

import numpy as np
import pyarrow as pa
import pytest

import corpus_pipeline
from binflow.llm import language_id, warc
from binflow.llm.queries import QUERIES, ORACLES

from ..conftest import same_rows
from .test_scans import brute_pii
from .test_similar import brute_join


@pytest.fixture(scope="module")
def model(spark, sf):
    return language_id.train(spark.read.parquet(f"{sf}/documents.parquet").where(~language_id.held_out()))


def test_held_out_accuracy(spark, sf):
    got = QUERIES["op6_language_id"](spark, sf).toPandas().merge(spark.read.parquet(f"{sf}/documents.parquet").toPandas()[["doc_id", "lang"]], on="doc_id")
    assert len(got) == 200
    assert (got["held_out"] == [zlib.crc32(str(i).encode()) % 3 == 1 for i in got["doc_id"]]).all()
    held = got[got["held_out"]]
    assert (held["lang"] == held["lang_pred"]).mean() > 0.97 and got["score"].between(0, 1).all()


def test_viterbi_is_the_best_path():
    r = np.random.default_rng(1)
    m = language_id.Model(["a", "b", "c"], r.random((3, language_id.BUCKETS)), np.ones((3, len(language_id.SCRIPT_NAMES))), penalty=1.5)
    sizes = [0, 1, 5, 7, 0, 3]
    first = np.r_[0, np.cumsum(sizes)]
    s = r.standard_normal((first[-1], 3)).astype(np.float32)
    got = m.labels(s, first)
    from itertools import product

    for a, b in zip(first[:-1], first[1:]):
        if b > a:
            value = lambda p: sum(float(s[a + i, x]) for i, x in enumerate(p)) - 1.5 * sum(x != y for x, y in zip(p, p[1:]))
            assert value(tuple(got[a:b])) == pytest.approx(max(map(value, product(range(3), repeat=b - a))), abs=1e-4)


def test_mixed_text_gets_spans(spark, sf, model):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    de, fr = (docs.where(f"lang = '{x}' and n_chars between 200 and 900").orderBy("doc_id").first()["text"] for x in ("de", "fr"))
    df = spark.createDataFrame([(1, de + "\n" + fr)], "doc_id long, text string")
    row = language_id.identify(df, model, spans=True).first()
    assert [s["lang"] for s in row["spans"]][:2] == ["de", "fr"] and abs(row["spans"][1]["start"] - len(de.encode())) < 60


def test_odd_texts(spark, model):
    odd = [(1, None), (2, ""), (3, "123 !? 45"), (4, "Привет мир"), (5, "the and of " * 20_000), (5, "the and of"), (None, "de la")]
    df = spark.createDataFrame(odd, "doc_id long, text string").selectExpr("*", "'zz' AS lang_pred2", "'x' AS spans")
    got = [(r["doc_id"], r["lang_pred"], r["lang_pred2"]) for r in language_id.identify(df, model, keep=["lang_pred2"]).collect()]
    assert len(got) == 7 and [x[1] for x in got[:3]] == ["und"] * 3 and all(x[1] in model.languages for x in got[3:]) and {x[2] for x in got} == {"zz"}
    assert language_id.identify(df.where("false"), model).count() == 0
    nothing = language_id.train(spark.createDataFrame([], "doc_id long, text string, lang string"))
    assert {r["lang_pred"] for r in language_id.identify(df, nothing).collect()} == {"und"}


def test_scripts_narrow():
    counts, scripts = np.ones((2, language_id.BUCKETS)), np.zeros((2, len(language_id.SCRIPT_NAMES)))
    scripts[0, language_id.SCRIPT_NAMES.index("latin")] = scripts[1, language_id.SCRIPT_NAMES.index("cyrillic")] = 100
    m = language_id.Model(["aa", "bb"], counts, scripts)
    assert m.predict(pa.array(["hello world", "привет мир", "שלום"]))[0] == ["aa", "bb", "aa"]


@pytest.mark.parametrize("name", sorted(ORACLES))
def test_queries_against_sql(spark, sf, duck, name):
    same_rows(QUERIES[name](spark, sf).toPandas(), duck.sql(ORACLES[name]).df(), 9)


def test_warc_records(spark, tmp_path):
    pages = spark.createDataFrame([(1, "http://a/", "<html><head><title> T  x</title><style>p{}</style></head><body><p>A &amp; B<script>var t='</p>';</script><br>c <b>d</b></body></html>"), (2, None, None), (3, "http://b/", "<script>never ends"), (3, "http://b/", "<script>never ends"), (None, "u", "é")], "page_id long, url string, html string")
    rows = warc.derive(warc.responses_of_pages(pages.selectExpr("*", "1 AS kind", "2 AS block"))).toPandas()
    assert len(rows) == 10 and rows["refers_to"].notna().all()
    text = rows[rows["kind"] == "conversion"].set_index("page_id")["block"]
    assert text[1] == "T x\nA & B\nc d" and text[2] == "" and text[3].tolist() == ["", ""]
    meta = rows[(rows["kind"] == "metadata") & (rows["page_id"] == 1)]["block"].iloc[0]
    assert "title: T x\r\n" in meta and "source-http-headers: HTTP/1.1 200 OK; " in meta
    assert (rows["content_length"] == [len(b.encode()) for b in rows["block"]]).all()
    derived = warc.derive(warc.responses_of_pages(pages))
    for members in (True, False):
        warc.write_records(derived, f"{tmp_path}/w{members}", members)
        back = warc.read_records(spark, f"{tmp_path}/w{members}/*.gz").toPandas()
        assert sorted(zip(back["record_id"], back["refers_to"], back["block"])) == sorted(zip(rows["record_id"], rows["refers_to"], rows["block"]))
    raw = b"".join(p.read_bytes() for p in (tmp_path / "wTrue").glob("*.gz"))
    assert sum(raw.count(m) for m in (b"\x1f\x8b\x08",)) >= 10  # a member for each record
    assert warc.derive(warc.responses_of_pages(pages.where("false"))).count() == 0


def test_each_step_of_a_page_is_worked_out_once(spark, sf):
    plan = QUERIES["op7_warc_derivatives"](spark, sf)._jdf.queryExecution().executedPlan().toString()
    assert [plan.count(f", {pattern}, ") for pattern, _ in warc.STEPS] == [1] * len(warc.STEPS)


def test_ends_and_entities_of_odd_pages_against_sql(spark):
    import duckdb

    htmls = ["", "\n", "\n \n", "a", "&", "&&amp;&lt", "a&amp;lt;b&#38;lt;", "&#x1F600;", "x\U0001f600", "<p>\U0001f600<p>", "a<p>\u2028", "a<p>\u0085", "a<p>\u2028<p>", "&#10;a&#10;", "<p> a <p> b <p>", "&nbsp;<br>a<br>&nbsp;", "&#0;&#xD800;&#1114112;&#9999999;&bogus;", "a\nb\u2029"]
    pages = spark.createDataFrame([(i, f"u{i}", h) for i, h in enumerate(htmls)], "page_id long, url string, html string")
    duck = duckdb.connect()
    duck.register("pages", pages.toPandas())
    same_rows(warc.derive(warc.responses_of_pages(pages)).toPandas(), duck.sql(ORACLES["op7_warc_derivatives"]).df(), 9)


def warc_response(uri, headers, body, date="2023-05-06T07:08:09Z"):
    block = f"HTTP/1.1 200 OK\r\n{headers}\r\n\r\n".encode() + body
    head = f"WARC/1.0\r\nWARC-Type: response\r\nWARC-Record-ID: <urn:uuid:{abs(hash(uri)) % 10**9}>\r\nWARC-Target-URI: {uri}\r\nWARC-Date: {date}\r\nContent-Type: application/http;\r\n msgtype=response\r\nContent-Length: {len(block)}\r\n\r\n"
    return head.encode() + block + b"\r\n\r\n"


def test_real_responses_are_derived(spark, tmp_path):
    import gzip

    html = "<title>Né</title><p>a &#233; &#xE9; &amp;#39; &#0; &bogus; &copy;</p>"
    chunked = b"".join(f"{len(c):x}\r\n".encode() + c + b"\r\n" for c in (html.encode()[:20], html.encode()[20:])) + b"0\r\n\r\n"
    records = [
        b"WARC/1.0\r\nWARC-Type: warcinfo\r\nWARC-Record-ID: <urn:uuid:0>\r\nContent-Length: 4\r\n\r\nWARC\r\n\r\n",
        warc_response("http://a/", "Content-Type: text/html; charset=utf-8", html.encode()),
        warc_response("http://b/", "Content-Type: text/html; charset=ISO-8859-1", html.encode("latin-1")),
        warc_response("http://c/", "Content-Type: text/html\r\nTransfer-Encoding: chunked", chunked),
        warc_response("http://d/", "Content-Type: text/html\r\nContent-Encoding: gzip", gzip.compress(html.encode())),
        warc_response("http://e/", "Content-Type: image/png", b"\x89PNG\r\n\r\nWARC/1.0"),
    ]
    (tmp_path / "in").mkdir()
    (tmp_path / "in" / "members.warc.gz").write_bytes(b"".join(map(gzip.compress, records)))
    (tmp_path / "in" / "plain.warc").write_bytes(b"".join(records))
    for name in ("members.warc.gz", "plain.warc"):
        responses = warc.responses_of_warc(spark, f"{tmp_path}/in/{name}")
        rows = warc.derive(responses, "record_id").toPandas()
        assert len(rows) == 10 and set(rows["date"]) == {"2023-05-06T07:08:09Z"}
        text = rows[rows["kind"] == "conversion"].set_index("target_uri")["block"]
        assert text["http://e/"] == "" and {text[f"http://{x}/"] for x in "abcd"} == {"Né\na é é &#39; &#0; &bogus; ©"}
        meta = rows[(rows["kind"] == "metadata") & (rows["target_uri"] == "http://b/")]["block"].iloc[0]
        assert "title: Né\r\n" in meta and "source-http-headers: HTTP/1.1 200 OK; Content-Type: text/html; charset=ISO-8859-1; " in meta


def test_more_than_256_languages():
    counts = np.zeros((300, language_id.BUCKETS))
    words = ["".join(chr(97 + (i // 26**k) % 26) for k in range(3)) * 3 for i in range(300)]
    for i, w in enumerate(words):
        (distinct, off), *_ = language_id.words_of(pa.array([w]))
        counts[i] = np.bincount(language_id.trigram_buckets(distinct, off)[0], minlength=language_id.BUCKETS)
    m = language_id.Model([f"{i:03d}" for i in range(300)], counts, np.ones((300, len(language_id.SCRIPT_NAMES))))
    assert m.predict(pa.array([words[299], words[7], words[260] + " " + words[260]]))[0] == ["299", "007", "260"]


def test_pipeline_against_a_plain_chain(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet").select(*corpus_pipeline.COLUMNS)
    extra = spark.createDataFrame([(90001, None, None, "s", 0), (90002, "", "en", "s", 0), (90003, "12 34 !", None, "s", 7), (90004, "write to a.b@c.de or call +1 (906) 555-7738 today please", None, "s", 55)], docs.schema)
    docs = docs.union(extra)
    one = corpus_pipeline.language_stage(spark, docs, sf).toPandas()
    want = {r["doc_id"]: r for r in docs.collect() if any(c.isalpha() for c in r["text"] or "")}
    assert set(one["doc_id"]) == set(want) and list(one.columns) == corpus_pipeline.COLUMNS and one["lang"].notna().all()
    assert all(r.text == want[r.doc_id]["text"] for r in one.itertuples())
    two = corpus_pipeline.near_duplicate_stage(spark, spark.createDataFrame(one), sf).toPandas()
    assert set(two["doc_id"]) == {i for i, _, c in brute_join(list(zip(one["doc_id"], one["text"]))) if i == c}
    three = corpus_pipeline.pii_stage(spark, spark.createDataFrame(two), sf).toPandas().set_index("doc_id")
    for r in two.itertuples():
        t = three.loc[r.doc_id]
        if not brute_pii(r.text):
            assert t["text"] == r.text and t["n_chars"] == r.n_chars
        else:
            assert not any(r.text[s:e] in t["text"] for s, _, e in brute_pii(r.text)) and t["n_chars"] == len(t["text"])
    assert three.loc[90004]["text"].startswith("write to <email> or call <phone>")
    four = corpus_pipeline.packing_stage(spark, spark.createDataFrame(three.reset_index()), sf)
    assert set(r["doc_id"] for r in four.select("doc_id").distinct().collect()) == set(three.index)


def test_pipeline_of_nothing(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet").where("false")
    for _, stage in corpus_pipeline.STAGES:
        docs = stage(spark, docs, sf)
    assert docs.count() == 0
