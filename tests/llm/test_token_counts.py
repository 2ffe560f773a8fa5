"""Flat token files: raw bytes, blocks that cut documents anywhere, and the whole query against the tiktoken library."""

from pathlib import Path

import numpy as np
import pytest

from spanlex.llm import bpe, common, token_counts as T

SEP = T.SEPARATORS[2]


def blocks(spark, files, size):
    rows = []
    for f, ids in files.items():
        data = np.array(ids, ">u2").tobytes()
        rows += [(f, k, data[at : at + 2 * size]) for k, at in enumerate(range(0, max(1, len(data)), 2 * size))]
    return spark.createDataFrame(rows, "file string, block long, data binary")


def plain(ids):
    out, held = [], 0
    for x in ids:
        if x == SEP:
            out.append(held)
            held = 0
        else:
            held += 1
    return out + [held] * (held > 0)


@pytest.mark.parametrize(("size", "group"), [(1, 2), (3, 2), (5, 3), (1000, 256)])
def test_blocks_are_stitched(spark, size, group):
    rng = np.random.default_rng(size)
    files = {"a": [1, 2, SEP, SEP, 3, 4, 5, SEP, 6], "b": [], "c": [SEP] * 5, "d": list(range(40)), "e": np.where(rng.random(300) < 0.1, SEP, 7).tolist()}
    got = sorted((r.file, r.ordinal, r.n_tokens) for r in T.count_tokens(blocks(spark, files, size), group=group).collect())
    assert got == sorted((f, k, n) for f, ids in files.items() for k, n in enumerate(plain(ids)))


def test_odd_bytes_are_an_error(spark):
    with pytest.raises(Exception, match="ends within an id"):
        T.count_tokens(spark.createDataFrame([("f", 0, b"abc")], "file string, block long, data binary")).collect()


def test_raw_files_and_whole_query(spark, tmp_path):
    tiktoken = pytest.importorskip("tiktoken")
    path, pattern = bpe.default_vocabulary()
    enc = tiktoken.Encoding("own", pat_str=pattern, mergeable_ranks=bpe.read_ranks(path), special_tokens={})
    docs = common.table(spark, "/root/testdata/sf0.001", "documents")
    texts = {r.doc_id: r.text or "" for r in docs.select("doc_id", "text").collect()}
    want = {d: len(enc.encode_ordinary(t)) for d, t in texts.items()}
    assert {r.doc_id: r.n_tokens for r in T.op6_token_counts(spark, "/root/testdata/sf0.001").collect()} == want
    # Small files and blocks; the files hold nothing but ids and separators.
    out = f"file://{tmp_path}/flat"
    got = T.document_counts(docs, out, block_bytes=64, file_bytes=5000).collect()
    assert {r.doc_id: r.n_tokens for r in got} == want
    files = sorted(Path(tmp_path, "flat", "kind=tokens").rglob("part-*.txt"))
    ids = [np.frombuffer(f.read_bytes(), ">u2") for f in files]
    assert len(files) > 5 and sum((x == SEP).sum() for x in ids) == len(texts) and all(x[-1] == SEP and x[x != SEP].max() < SEP for x in ids)
    assert sum(len(x) for x in ids) == sum(want.values()) + len(texts)


def test_width():
    assert T.width_of(50257) == 2 and T.width_of(50304) == 2 and T.width_of(50305) == 4 and T.width_of(200000) == 4
    assert all(len(s.to_bytes(w, "big").decode()) == 1 for w, s in T.SEPARATORS.items())


def test_nulls_and_repeats(spark):
    docs = spark.createDataFrame([(1, None), (1, None), (None, "a b"), (None, "a b"), (2, ""), (3, "word " * 30000)], "doc_id long, text string")
    got = sorted(((r.doc_id, r.n_tokens) for r in T.document_counts(docs, common.new_path(spark, "flat")).collect()), key=str)
    one = len(bpe.Codec(bpe.read_ranks(bpe.default_vocabulary()[0]), bpe.default_vocabulary()[1]).encode(["word " * 30000])[0])
    assert got == sorted([(1, 0), (1, 0), (None, 2), (None, 2), (2, 0), (3, one)], key=str)
