"""Empty tables, nulls and clashing columns for every operator, and the pipeline against plain Python."""

import hashlib

import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from spanlex.llm import bpe, common, decontaminate, perplexity, pii, quality, secrets, similar, simhash, substrings, token_counts, urls

from .test_decontaminate import plain as plain_leaks
from .test_similar import brute_force

DIR = "/root/testdata/sf0.001"
ITEMS = "item_id long, text string"
OPS = {
    "secrets": secrets.find_secrets,
    "pii": pii.find_personal_data,
    "redact": pii.redact_documents,
    "quality": perplexity.judge,
    "simhash": simhash.near_duplicates,
    "unique": similar.drop_similar,
    "substrings": substrings.remove_repeats,
    "leaks": lambda d: decontaminate.find_leaks(d, d.sparkSession.createDataFrame([(1, "never found anywhere in these few texts")], ITEMS)),
    "clean": lambda d: decontaminate.drop_leaks(d, d.sparkSession.createDataFrame([(1, "never found anywhere in these few texts")], ITEMS)),
    "classifier": lambda d: quality.score(d, quality.train(d, d.sparkSession.createDataFrame([(1, 1)], "doc_id long, quality int"))),
    "encode": bpe.encode,
    "bpe": bpe.round_trip,
    "tokens": lambda d: token_counts.document_counts(d, common.new_path(d.sparkSession, "flat")),
}
#: Names that operators use inside, as columns of the documents.
CLASHES = ("fp", "key", "root", "least", "component_id", "spans", "d", "h", "text_hash", "_gone", "_twice", "score", "ids", "roles", "lang", "kept", "n")


@pytest.mark.parametrize("name", OPS)
def test_empty_table(spark, name):
    assert OPS[name](spark.createDataFrame([], "doc_id long, text string, lang string")).count() == 0


@pytest.mark.parametrize("name", OPS)
def test_clashing_columns_and_nulls(spark, name):
    docs = spark.createDataFrame([(1, "some words of a text"), (1, "some words of a text"), (2, None), (None, None), (None, "x"), (3, ""), (4, "ü" * 30000 + " \U0001f600")], "doc_id long, text string")
    docs = docs.withColumns({c: F.lit("en") for c in CLASHES})
    rows = OPS[name](docs).count()
    # One of the two equal rows, one of the three empty texts (that with the least id), "x" and the long text stay.
    assert rows == {"leaks": 0, "unique": 4}.get(name, 7)


def test_urls_and_tokens_of_nothing(spark):
    assert urls.judge(spark.createDataFrame([], "page_id long, url string")).count() == 0
    assert token_counts.count_tokens(spark.createDataFrame([], "file string, block long, data binary")).count() == 0


def test_ties_and_repeats_in_ids(spark):
    docs = spark.createDataFrame([(7, "a b c d e f"), (7, "other words stand in this one here"), (5, "a b c d e f")], "doc_id long, text string")
    assert {(r.doc_id, r.component_id) for r in simhash.near_duplicates(docs).collect()} >= {(5, 5), (7, 5)}
    assert sorted(r.n_removed for r in substrings.remove_repeats(docs, length=6, seed=3).collect()) == [0, 6, 6]


def plain_pipeline(spark):
    """The stages one document at a time; the fitted models are those of the operators."""
    tiktoken = pytest.importorskip("tiktoken")
    read = lambda name: spark.read.parquet(f"{DIR}/{name}.parquet")
    docs = read("documents")
    model = quality.train(docs, read("labels"))
    text = {r.doc_id: r.text or "" for r in docs.collect()}
    text = {d: t for d, t in text.items() if model.score(quality.features(t)[None].astype(float))[0] >= quality.THRESHOLD}
    ids = list(text)
    text = {ids[k]: text[ids[k]] for k in brute_force(list(text.items()))}
    leaking = {d for d, _ in plain_leaks([(r.item_id, r.text) for r in read("benchmark").collect()], text.items())}
    text = {d: t for d, t in text.items() if d not in leaking}
    path, pattern = bpe.default_vocabulary()
    enc = tiktoken.Encoding("own", pat_str=pattern, mergeable_ranks=bpe.read_ranks(path), special_tokens={})
    sha = lambda b: hashlib.sha256(b).hexdigest()
    out = {}
    for r in pii.find_personal_data(docs.where(F.col("doc_id").isin(list(text)))).collect():
        ids = enc.encode_ordinary(r.redacted or "")
        out[r.doc_id] = (len(ids), sha(",".join(map(str, ids)).encode()), sha((r.redacted or "").encode()))
    return out


def test_pipeline_as_plain_python(spark):
    got = {r.doc_id: (r.n_tokens, r.ids_sha256, r.decoded_sha256) for r in corpus_pipeline.run(spark, DIR).collect()}
    assert got and got == plain_pipeline(spark)


def pipeline_of(spark, docs, tmp_path):
    """run() over these documents, beside the small labels and test items."""
    out = f"{tmp_path}/sf"
    docs.write.parquet(f"{out}/documents.parquet")
    for name in ("labels", "benchmark"):
        spark.read.parquet(f"{DIR}/{name}.parquet").write.parquet(f"{out}/{name}.parquet")
    return corpus_pipeline.run(spark, out)


COLUMNS = "doc_id long, text string, lang string, source string, n_chars long"


def test_pipeline_of_nothing(spark, tmp_path):
    assert pipeline_of(spark, spark.createDataFrame([], COLUMNS), tmp_path).count() == 0


def test_pipeline_of_odd_rows(spark, tmp_path):
    """Nulls, empty and very long texts, repeated rows and ids, and clashing columns; without enough positives nothing is good."""
    good = spark.read.parquet(f"{DIR}/documents.parquet").select("doc_id", "text", "lang", "source", "n_chars")
    long = " ".join(r.text for r in good.where("text IS NOT NULL").limit(40).collect()) * 3
    odd = spark.createDataFrame([(900001, None, "en", None, 0), (900002, "", "en", None, 0), (None, long, "en", None, 0), (None, long, "en", None, 0), (900003, long, None, None, 0)], COLUMNS)
    docs = good.unionByName(good.limit(50)).unionByName(odd).withColumns({c: F.lit("k") for c in ("cls", "root", "fp", "spans", "key")})
    rows = pipeline_of(spark, docs, tmp_path).collect()
    ids = [r.doc_id for r in rows if r.doc_id is not None]
    assert rows and len(ids) == len(set(ids)) and sum(r.doc_id is None for r in rows) <= 1


def test_stages_keep_columns(spark):
    docs = spark.read.parquet(f"{DIR}/documents.parquet")
    for _, stage in corpus_pipeline.STAGES[:-1]:
        assert stage(spark, docs, DIR).schema.names == docs.schema.names
