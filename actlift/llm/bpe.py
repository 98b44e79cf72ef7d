"""BPE encoding and decoding through a table of distinct words.

Words are split and counted in Spark; the table holds each distinct word's ids. Words frequent enough that
only ``TABLE_WORDS`` can exist (count >= total / TABLE_WORDS) are encoded once, in the table, which is then a
broadcast of proven size; a rarer word is encoded by the task that meets it, once per task while its bounded
memory lasts. Either way ids go back by position. Decoding joins the sequence of ids with the vocabulary's pieces (fixed
size, in every worker) by a columnar gather, and joins each text's pieces; it reads nothing but the ids.

``encode_joined`` and ``decode_joined`` do both by joins alone, with the same results, where moving every token is affordable.
Words are split by a fast form of the default vocabulary's own normaliser and splitter, if the file has exactly those;
any other file goes through the library's, and decodes by its own decoder if it has one.

Null text encodes as the empty text and null ids decode to null; repeated rows and extra columns pass through, and a
column named as an output (``n_tokens``, ``ids``, ``decoded``) is replaced. An empty table gives an empty result.
"""

from __future__ import annotations

import hashlib
import json
import re
from collections import Counter
from collections.abc import Iterator
from unicodedata import is_normalized

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .shared import materialise, trimmed, unused

TABLE_WORDS = 100_000
MEMO_WORDS = 150_000
#: Most bytes of pieces that one gather may make (a string array holds 2 GB).
DECODE_BYTES = 1 << 26
DEFAULT_TOKENIZER = "word_bpe_49k.json"


def tokenizer_path(name: str = DEFAULT_TOKENIZER) -> str:
    from actlift import _tokenizer_assets

    return _tokenizer_assets.path(name)


class WordCodec:
    """The tokenizer's own parts: normaliser, splitter and model, taken apart so that words can be encoded once."""

    #: The splitter of the vocabulary, for letters up to U+024F where all Unicode versions agree.
    LETTERS = r"A-Za-zªµºÀ-ÖØ-öø-ɏ"
    NUMBERS = r"0-9²³¹¼-¾"
    SPLIT = re.compile(rf"'s|'t|'re|'ve|'m|'ll|'d|[{LETTERS}]+|[{NUMBERS}]|[^\s{LETTERS}{NUMBERS}]+")
    #: Fixed value: what the normaliser and splitter must hash to for the form above to stand for them.
    KNOWN = "030f605e4f340b0458c72cba5c104920ded9b7910a25d9e82c455d4a8374b9a5"
    ODD = re.compile(r"[^\x00-\x1b\x20-ɏ‐-‧€]")

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        self.tok = Tokenizer.from_file(path)
        parts = json.loads(self.tok.to_str())
        self.plain = hashlib.sha256(json.dumps([parts.get(k) for k in ("normalizer", "pre_tokenizer")], sort_keys=True).encode()).hexdigest() == self.KNOWN
        self.blanks = parts.get("decoder") is None
        self.special = {t.content: i for i, t in self.tok.get_added_tokens_decoder().items()}
        self.cut = re.compile("(" + "|".join(map(re.escape, sorted(self.special, key=len, reverse=True))) + ")") if self.special else None
        self.size = self.tok.get_vocab_size(with_added_tokens=True)
        self.pieces = [self.tok.id_to_token(i) or "" for i in range(self.size)]
        self.piece_column = pa.array(self.pieces, pa.string())
        self.longest = max((len(p.encode()) for p in self.pieces), default=0) + 1

    def words(self, text: str | None) -> list[str]:
        """Normalised words in order; special tokens stand as themselves."""
        if not text:
            return []
        parts = self.cut.split(text) if self.cut and any(s in text for s in self.special) else [text]
        out: list[str] = []
        for k, part in enumerate(parts):
            if k % 2:
                out.append(part)
            elif part:
                out += self._split(part)
        return out

    def _split(self, text: str) -> list[str]:
        """Within the plain range, composed and lower-cased text splits as the library would split it (white space
        only separates); any other text goes through the library's normaliser and splitter."""
        if self.plain and (text.isascii() or is_normalized("NFC", text)):
            low = text.lower()
            if not self.ODD.search(low):
                return self.SPLIT.findall(low)
        norm = self.tok.normalizer.normalize_str(text) if self.tok.normalizer else text
        return [norm[a:b] for _, (a, b) in self.tok.pre_tokenizer.pre_tokenize_str(norm)]

    def encode_word(self, word: str) -> bytes:
        """Ids of one word as little-endian unsigned 32-bit integers."""
        if word in self.special:
            return np.array([self.special[word]], "<u4").tobytes()
        ids: list[int] = []
        for piece, _ in self.tok.pre_tokenizer.pre_tokenize_str(word):
            ids += [t.id for t in self.tok.model.tokenize(piece)]
        return np.array(ids, "<u4").tobytes()

    def decode(self, ids: bytes) -> str:
        """Ids -> pieces joined by one blank, as a vocabulary without a decoder is joined; else by the file's decoder."""
        if not self.blanks:
            return self.tok.decode(np.frombuffer(ids, "<u4").tolist(), skip_special_tokens=False)
        return " ".join([self.pieces[i] for i in np.frombuffer(ids, "<u4").tolist()])

    def decode_column(self, ids: list[bytes | None]) -> list[str | None]:
        """``decode`` of every entry, many at once; one too large for a gather is decoded alone."""
        if not self.blanks:
            return [None if x is None else self.decode(x) for x in ids]
        out: list[str | None] = []
        most, lo = DECODE_BYTES // self.longest, 0
        while lo < len(ids):
            hi, n = lo, 0
            while hi < len(ids) and (n + len(ids[hi] or b"") // 4 <= most):
                n += len(ids[hi] or b"") // 4
                hi += 1
            if hi == lo:
                out.append(self.decode(ids[lo]))
                lo += 1
                continue
            part = [x or b"" for x in ids[lo:hi]]
            ends = np.cumsum([0, *(len(x) // 4 for x in part)])
            pieces = self.piece_column.take(pa.array(np.frombuffer(b"".join(part), "<u4")))
            texts = pc.binary_join(pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pieces), " ").to_pylist()
            out += [None if x is None else t for x, t in zip(ids[lo:hi], texts, strict=True)]
            lo = hi
        return out


def _codec(path: str, kept: dict[str, WordCodec] = {}) -> WordCodec:  # noqa: B006 - one codec per worker and path
    if path not in kept:
        kept[path] = WordCodec(path)
    return kept[path]


def count_words(docs: DataFrame, path: str) -> DataFrame:
    """(word, n) over all texts; each task combines before it shuffles, with bounded memory."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codec, seen = _codec(path), Counter()

        def flush() -> pa.RecordBatch:
            out = pa.RecordBatch.from_arrays([pa.array(list(seen.keys()), pa.string()), pa.array(list(seen.values()), pa.int64())], ["word", "n"])
            seen.clear()
            return out

        for batch in batches:
            for text in batch.column(0):
                seen.update(codec.words(text.as_py()))
                if len(seen) > 200_000:
                    yield flush()
        yield flush()

    return docs.select("text").mapInArrow(trimmed(run), "word string, n long").groupBy("word").agg(F.sum("n").alias("n"))


def word_table(docs: DataFrame, path: str, table_words: int = TABLE_WORDS) -> DataFrame:
    """(word, n, ids): the frequent words, each encoded once. At most ``table_words`` rows, since counts add up to the total."""
    counts = materialise(count_words(docs, path), "words")
    total = counts.agg(F.sum("n")).first()[0] or 0

    return _encoded(counts.where(F.col("n") * F.lit(table_words) >= F.lit(total)), path)


def _encoded(counts: DataFrame, path: str) -> DataFrame:
    """(word, n) -> (word, n, ids)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codec = _codec(path)
        for batch in batches:
            ids = [codec.encode_word(w) for w in batch.column(0).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(ids, pa.binary())], ["word", "n", "ids"])

    return counts.mapInArrow(trimmed(run), "word string, n long, ids binary")


class _Words(dict):
    """word -> ids: from the table if the word is there, else encoded here; bounded."""

    def __init__(self, codec: WordCodec, table: dict[str, bytes]):
        super().__init__()
        self.codec, self.table = codec, table

    def __missing__(self, word: str) -> bytes:
        ids = self.table.get(word)
        if ids is None:
            ids = self.codec.encode_word(word)
        if len(self) >= MEMO_WORDS:
            self.clear()
        self[word] = ids
        return ids


def _shared_table(docs: DataFrame, path: str, table_words: int):
    rows = word_table(docs, path, table_words).select("word", "ids").toArrow()
    return docs.sparkSession.sparkContext.broadcast(dict(zip(rows.column(0).to_pylist(), rows.column(1).to_pylist(), strict=True)))


def _per_text(docs: DataFrame, keep: list[str], path: str, table_words: int, columns: list[tuple[str, str, pa.DataType]], make) -> DataFrame:
    """The kept columns plus ``columns``, for every row of a table with a text; make(codec, ids of some texts) yields a tuple a text."""
    shared = _shared_table(docs, path, table_words)
    fields = ", ".join([*(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.select(*keep).schema.fields), *(f"`{n}` {t}" for n, t, _ in columns)])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codec = _codec(path)
        known = _Words(codec, shared.value)
        for batch in batches:
            for lo in range(0, batch.num_rows, 256):
                part = batch.slice(lo, 256)
                made = make(codec, [b"".join(map(known.__getitem__, codec.words(t.as_py()))) for t in part.column(len(keep))])
                new = [pa.array([m[k] for m in made], kind) for k, (_, _, kind) in enumerate(columns)]
                yield pa.RecordBatch.from_arrays([*part.columns[: len(keep)], *new], [*keep, *(c[0] for c in columns)])

    return docs.select(*keep, F.col("text").alias(unused(docs.select(*keep), "whole"))).mapInArrow(trimmed(run), fields)


def encode(docs: DataFrame, path: str | None = None, table_words: int = TABLE_WORDS) -> DataFrame:
    """Add n_tokens and ids (binary, little-endian uint32) to ``docs`` (needs a column text)."""
    keep = [n for n in docs.columns if n not in ("n_tokens", "ids")]

    def make(codec: WordCodec, texts: list[bytes]) -> list[tuple[int, bytes]]:
        return [(len(ids) // 4, ids) for ids in texts]

    return _per_text(docs, keep, path or tokenizer_path(), table_words, [("n_tokens", "long", pa.int64()), ("ids", "binary", pa.binary())], make)


def decode(df: DataFrame, path: str | None = None, ids: str = "ids", out: str = "decoded") -> DataFrame:
    """Add the decoded text: ids joined with the id-to-piece list of the vocabulary (fixed size, loaded per worker)."""
    import pandas as pd

    path = path or tokenizer_path()

    @F.pandas_udf("string")
    def run(column):
        codec = _codec(path)
        return pd.Series(codec.decode_column(column.tolist()), column.index, dtype=object)

    return df.withColumn(out, run(F.col(ids)))


def encode_joined(docs: DataFrame, path: str | None = None, table_words: int = TABLE_WORDS) -> DataFrame:
    """``encode`` with the table of all distinct words, each encoded once, joined back by position: frequent words meet their
    tokens by broadcast, the others through a shuffle, and every token moves to its text. See README for its cost."""
    path, row = path or tokenizer_path(), unused(docs, "row")
    held = materialise(docs.withColumn(row, F.monotonically_increasing_id()), "numbered")

    def split(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codec = _codec(path)
        for batch in batches:
            for name, text in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                words = codec.words(text.as_py())
                for lo in range(0, len(words), 100_000):
                    some = words[lo : lo + 100_000]
                    yield pa.RecordBatch.from_arrays([pa.array([name] * len(some), pa.int64()), pa.array(range(lo, lo + len(some)), pa.int64()), pa.array(some, pa.string())], ["row", "pos", "word"])

    tokens = held.select(row, "text").mapInArrow(trimmed(split), "row long, pos long, word string")
    counts = materialise(count_words(held, path), "words")
    total = counts.agg(F.sum("n")).first()[0] or 0
    table = materialise(_encoded(counts, path), "table")
    often = F.col("n") * F.lit(table_words) >= F.lit(total)
    hot = F.broadcast(table.where(often).select("word", "ids"))
    placed = tokens.join(hot, "word").unionByName(tokens.join(hot.select("word"), "word", "left_anti").join(table.where(~often).select("word", "ids"), "word"))
    whole = placed.groupBy("row").agg(F.array_sort(F.collect_list(F.struct("pos", F.hex("ids").alias("ids")))).alias("t")).select(F.col("row").alias(row), F.unhex(F.array_join("t.ids", "")).alias("ids"))
    keep = [n for n in docs.columns if n not in ("n_tokens", "ids")]
    ids = F.coalesce("ids", F.lit("").cast("binary"))
    return held.select(row, *keep).join(whole, row, "left").select(*keep, (F.octet_length(ids) / 4).cast("long").alias("n_tokens"), ids.alias("ids"))


def decode_joined(df: DataFrame, path: str | None = None, ids: str = "ids", out: str = "decoded") -> DataFrame:
    """``decode`` by a join of every id with the vocabulary's (id, piece) table, which is broadcast (fixed size), and a shuffle
    that puts the pieces together by text. Only for vocabularies without a decoder of their own. See README for its cost."""
    path, row = path or tokenizer_path(), unused(df, "row")
    codec = _codec(path)
    if not codec.blanks:
        raise ValueError("the file has a decoder of its own: pieces cannot be joined one by one")
    held = materialise(df.withColumn(row, F.monotonically_increasing_id()), "numbered")
    vocabulary = F.broadcast(df.sparkSession.createDataFrame(list(enumerate(codec.pieces)), "id long, piece string"))

    def split(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for name, raw in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                got = np.frombuffer(raw or b"", "<u4").astype(np.int64)
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(got), name)), pa.array(np.arange(len(got))), pa.array(got)], ["row", "pos", "id"])

    pieces = held.select(row, ids).mapInArrow(trimmed(split), "row long, pos long, id long").join(vocabulary, "id")
    whole = pieces.groupBy("row").agg(F.array_sort(F.collect_list(F.struct("pos", "piece"))).alias("t")).select(F.col("row").alias(row), F.array_join("t.piece", " ").alias("decoded_text"))
    text = F.when(F.col(ids).isNotNull(), F.coalesce("decoded_text", F.lit(""))).alias(out)
    return held.join(whole, row, "left").select(*[c for c in df.columns if c != out], text)


def digest(docs: DataFrame, path: str | None = None, table_words: int = TABLE_WORDS, keep: tuple[str, ...] = ("doc_id",), with_ids: bool = False) -> DataFrame:
    """The kept columns, n_tokens, hashes of ids and of the text decoded from the text's sequence of ids, and the ids on
    request: encoding and decoding in one pass, so that neither texts nor decoded texts travel back."""

    def make(codec: WordCodec, texts: list[bytes]) -> list[tuple]:
        return [(len(ids) // 4, hashlib.sha256(ids).hexdigest(), hashlib.sha256(text.encode()).hexdigest(), ids) for ids, text in zip(texts, codec.decode_column(texts), strict=True)]

    columns = [("n_tokens", "long", pa.int64()), ("ids_sha256", "string", pa.string()), ("decoded_sha256", "string", pa.string()), ("ids", "binary", pa.binary())]
    return _per_text(docs, list(keep), path or tokenizer_path(), table_words, columns if with_ids else columns[:3], make)
