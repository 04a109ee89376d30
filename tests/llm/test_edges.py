"""Nulls, empty and very long texts, repeated rows, empty tables and clashing column names, in every operator and stage."""

import zlib

import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from poscube.llm import decontaminate, fingerprint, html_extract, jaccard_join, language_id, mixing, quality, secret_scan, token_files, url_filter

#: Columns whose names the operators use themselves.
CLASHES = ("rank string", "finish int", "pass int", "size long", "n int", "g int", "part int", "row long", "label long", "score double", "text_hash long", "spans string", "target double", "token string", "v int", "tie int", "class string", "copy int")
ENGLISH = "the quick brown fox jumps over the lazy dog and runs away from here as fast as it can"
GERMAN = "der schnelle braune fuchs springt über den faulen hund und läuft so schnell er kann davon"


@pytest.fixture(scope="module")
def docs(spark):
    rows = [(i, f"{(ENGLISH, GERMAN)[i % 2]} {' '.join(f'w{(i * 7 + k) % 50}' for k in range(20))}", ("en", "de")[i % 2], ("a", None, "b")[i % 3]) for i in range(40)]
    rows += [(100, None, "en", "a"), (101, "", None, None), (102, " \t\n", "de", "b"), (None, ENGLISH, "en", "a"), (None, None, None, None), (103, "12 34", None, "a")]
    rows += [(104, ENGLISH + " copy one two three", "en", "b")] * 3 + [(104, GERMAN, "de", "b")]
    rows += [(105, " ".join(f"{ENGLISH} {k}" for k in range(4000)), "en", "a")]  # about 350 KB
    frame = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string").withColumn("n_chars", F.char_length("text").cast("long"))
    for clash in CLASHES:
        name, kind = clash.split()
        frame = frame.withColumn(name, F.lit(None).cast(kind))
    return frame.repartition(3).cache()


@pytest.fixture(scope="module")
def folder(spark, docs, tmp_path_factory):
    path = str(tmp_path_factory.mktemp("edges"))
    docs.write.parquet(f"{path}/documents.parquet")
    bench = [(1, "w1 w2 w3 w4 w5 w6 w7 w8 never there"), (2, None), (3, ""), (None, "null number of an item that nothing holds")]
    spark.createDataFrame(bench, "item_id long, text string").write.parquet(f"{path}/benchmark.parquet")
    return path


def _stages(spark, docs, folder):
    for name, stage in corpus_pipeline.STAGES[:-1]:
        after = corpus_pipeline.staged(stage(spark, docs, folder))
        assert after.columns == docs.columns, name
        yield name, docs, after
        docs = after


def test_stages(spark, docs, folder):
    kept = {}
    for name, _, after in _stages(spark, docs, folder):
        kept[name] = after.select("doc_id", "text").collect()
    first, second, third, last = kept.values()
    assert not {100, 101, 102, 103} & {r["doc_id"] for r in first} and sum(r["doc_id"] == 104 for r in first) == 4
    assert sum(r["doc_id"] == 104 for r in second) <= 1 and any(r["doc_id"] is None for r in second)
    assert set(third) <= set(second) and set(last) <= set(third)
    out = corpus_pipeline.token_output(spark, docs, folder)
    assert out.columns == ["doc_id", "start", "n_tokens", "ids_crc32"] and out.count() == docs.count()


def test_stages_of_an_empty_table(spark, docs, folder):
    for name, _, after in _stages(spark, docs.limit(0), folder):
        assert after.isEmpty(), name
    assert corpus_pipeline.token_output(spark, docs.limit(0), folder).isEmpty()


def test_nulls_through_every_stage(spark, docs, folder):
    """Each stage by itself takes the rows that the first one drops."""
    for name, stage in corpus_pipeline.STAGES[2:-1]:  # the join: in test_operators
        after = {(r["doc_id"], r["text"]) for r in stage(spark, docs, folder).select("doc_id", "text").collect()}
        if name != "mixing sources to target weights":
            assert {(100, None), (101, ""), (102, " \t\n"), (None, None)} <= after, name
        assert after <= {(r["doc_id"], r["text"]) for r in docs.collect()}, name


def test_operators(spark, docs):
    n = docs.count()
    bench = spark.createDataFrame([(7, ENGLISH)], "item_id long, text string")
    leaks = decontaminate.leaks(docs, bench).collect()
    assert {r["doc_id"] for r in leaks} >= {None, 104, 105} and len([r for r in leaks if r["doc_id"] == 104]) == 3
    prints = fingerprint.pairs_with_next(docs)
    assert prints.count() == n and prints.filter("doc_id = 104").select("fingerprint").distinct().count() == 2
    labels = docs.select("doc_id", (F.col("doc_id") % 2).cast("int").alias("quality"))
    machine = quality.train(docs, labels)
    scores = quality.score(docs, machine)
    assert scores.count() == n and scores.filter("score < 0 or score > 1 or score is null").isEmpty()
    found = {(r["doc_id"], r["lang_pred"]) for r in language_id.identify(docs).collect()}
    assert {(100, "und"), (101, "und"), (102, "und"), (103, "und"), (105, "en"), (104, "de"), (104, "en")} <= found
    assert mixing.allocation(docs).count() == n and secret_scan.scan(docs).count() == n
    left = jaccard_join.one_of_each(docs)
    assert left.columns == docs.columns and {(100, None), (101, ""), (102, " \t\n"), (None, None), (None, ENGLISH)} <= {(r["doc_id"], r["text"]) for r in left.collect()}


def test_operators_on_empty_tables(spark, docs):
    none = docs.limit(0)
    machine = quality.train(none, spark.createDataFrame([], "doc_id long, quality int"))
    assert quality.score(none, machine).isEmpty() and {r["score"] for r in quality.score(docs, machine).collect()} == {0.5}
    assert language_id.identify(none).isEmpty() and {r["lang_pred"] for r in language_id.identify(docs, language_id.train(none)).collect()} == {"und"}
    assert fingerprint.pairs_with_next(none).isEmpty()


def test_repeated_numbers_in_token_files(spark, docs, tmp_path):
    from tokenizers import Tokenizer

    tokenizer = Tokenizer.from_str(token_files.tokenizer_json())
    token_files.write_tokens(docs, str(tmp_path / "files"))
    rows = sorted(token_files.read_tokens(spark, str(tmp_path / "files")).collect(), key=lambda r: r["start"])
    numbers = [r["doc_id"] for r in rows]
    assert numbers == sorted(numbers, key=lambda d: (d is None, d or 0)) and len(rows) == docs.count()
    at = 0
    for r in rows:
        assert r["start"] == at and r["ids"][-1] == 0
        at += r["n_tokens"]
    want = sorted((r["doc_id"] is None, r["doc_id"] or 0, zlib.crc32(repr([*tokenizer.encode(r["text"] or "", add_special_tokens=False).ids, 0]).encode())) for r in docs.collect())
    assert sorted((r["doc_id"] is None, r["doc_id"] or 0, zlib.crc32(repr(r["ids"]).encode())) for r in rows) == want


def test_very_long_urls_and_pages(spark):
    long = "x" * 300_000
    pages = spark.createDataFrame([(1, f"http://a.example.org/{long}"), (2, f"http://{long}.com/"), (3, None), (3, None)], "page_id long, url string")
    none = spark.createDataFrame([], "page_id long, good int")
    got = {r["page_id"]: r for r in url_filter.judge_urls(pages, none).collect()}
    assert len(got[1]["path"]) == 300_001 and len(got[2]["host"]) == 300_004 and got[3]["host"] == ""
    page = "<div>" + "".join(f"<p>paragraph {k} of a very long page</p>" for k in range(20_000)) + "</div>"
    text = html_extract.main_text(page)
    assert text.startswith("paragraph 0 ") and text.endswith("19999 of a very long page") and len(text) > 600_000
    assert html_extract.main_text("<div>" * 20_000 + "deep" + "</div>" * 20_000) == "deep"
