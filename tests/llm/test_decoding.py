"""Decoding starts from the ids, and from nothing else."""

from __future__ import annotations

import hashlib

import numpy as np

from actlift.llm import bpe

TEXTS = ["some words, and some more", "", None, "Ünïcödé – text 漢字 😀", "word " * 3000, "unbelievablyrareword 12345"]


def make(spark):
    return spark.createDataFrame(list(enumerate(TEXTS)), "doc_id long, text string")


def test_the_hash_of_the_decoded_text_follows_the_ids(spark, monkeypatch):
    """With ids shifted by one after the words are looked up, the decoded text must be that of the shifted ids."""
    codec = bpe.WordCodec(bpe.tokenizer_path())
    seen = []

    class Local:
        @staticmethod
        def mapInArrow(run, fields):  # noqa: N802
            import pyarrow as pa

            batch = pa.RecordBatch.from_arrays([pa.array(range(len(TEXTS)), pa.int64()), pa.array(TEXTS, pa.string())], ["doc_id", "_text"])
            return [r for b in run(iter([batch])) for r in b.to_pylist()]

    class Docs:
        def __init__(self, real):
            self.real = real

        def select(self, *columns):
            return Local if len(columns) == 2 else self.real.select(*columns)

    class Shared:
        value: dict = {}

    def shifted(word):
        ids = (np.frombuffer(codec.encode_word(word), "<u4") + 1) % codec.size
        seen.append(word)
        return ids.astype("<u4").tobytes()

    class Fake(bpe.WordCodec):
        def encode_word(self, word):
            return shifted(word)

        def decode(self, ids):
            raise AssertionError("decoded word by word")

    monkeypatch.setattr(bpe, "_codec", lambda path: Fake(path))
    monkeypatch.setattr(bpe, "_shared_table", lambda *_: Shared)
    rows = bpe.digest(Docs(make(spark)))
    assert seen
    for row, text in zip(rows, TEXTS, strict=True):
        ids = b"".join(shifted(w) for w in codec.words(text))
        assert row["ids_sha256"] == hashlib.sha256(ids).hexdigest()
        assert row["decoded_sha256"] == hashlib.sha256(codec.decode(ids).encode()).hexdigest()


def test_many_at_once_equal_one_by_one(spark, monkeypatch):
    codec = bpe.WordCodec(bpe.tokenizer_path())
    ids = [None if t is None else b"".join(map(codec.encode_word, codec.words(t))) for t in TEXTS]
    want = [None if x is None else codec.decode(x) for x in ids]
    for most in (1, 40 * codec.longest, bpe.DECODE_BYTES):
        monkeypatch.setattr(bpe, "DECODE_BYTES", most)
        assert codec.decode_column(ids) == want
    back = bpe.decode(bpe.encode(make(spark))).orderBy("doc_id").collect()
    assert [r["decoded"] for r in back] == [x or "" for x in want]


def test_the_pipeline_decodes_the_ids_it_returns(spark):
    import corpus_pipeline as cp

    docs = spark.createDataFrame([(k, t, "en", "s") for k, t in enumerate(TEXTS)], "doc_id long, text string, lang string, source string")
    codec, name = bpe.WordCodec(bpe.tokenizer_path()), cp.STAGES[-1][0]
    rows = dict(cp.STAGES)[name](spark, docs, "").collect()
    assert len(rows) == len(TEXTS)
    for r in rows:
        assert r["decoded_sha256"] == hashlib.sha256(codec.decode(r["ids"]).encode()).hexdigest()
