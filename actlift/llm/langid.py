"""Language identification by segmentation-marginalised unigrams.

Each language has probabilities for the pieces of a fixed public vocabulary. A word's likelihood is the sum, over
all ways to cut it into pieces, of the products of their probabilities (forward algorithm); a text's is the
product over its words. Probabilities are fitted by expectation-maximisation over distinct (language, word)
counts of a bounded sample of labelled rows; scoring covers all texts whole.

A word is a whole run of letters, however long: sums are rescaled as they go, so no run is cut. Expected uses are
added as integers (units of 2**-20), so that the model does not depend on the order of rows. Null text, or a text
without letters, is ``und`` with score 0. Rows without a usable label are scored and never learnt from; with no
labelled row at all every text is ``und``. Repeated rows are scored alike; ties go to the first language by name;
extra columns are not read; an empty table gives an empty result.
"""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .shared import crc_mod, materialise, release, trimmed

#: Bound of the training sample: so many rows of a language, in expectation.
ROWS_PER_LANGUAGE = 1_500
EM_ROUNDS, SMOOTHING, UNKNOWN, MEMO_WORDS = 3, 0.01, 1e-8, 250_000
#: Letters between two rescalings: far fewer than it takes the least probability to leave the range of a double.
RESCALE = 8
#: Resolution of an expected use.
UNIT = 1 << 20
LETTERS = re.compile(r"[^\W\d_]+")
MARK = "▁"


def vocabulary_path(name: str = "piece_bpe_32k.model") -> str:
    from actlift import _tokenizer_assets

    return _tokenizer_assets.path(name)


class Lattice:
    """All cuts of words into vocabulary pieces, found by walking a trie of the pieces for many words at once."""

    def __init__(self, path: str):
        import sentencepiece

        model = sentencepiece.SentencePieceProcessor(model_file=path)
        found = {p for p in (model.id_to_piece(i) for i in range(model.get_piece_size())) if p.lower() == p and p.lstrip(MARK).isalpha()}
        self.ids = {p: i for i, p in enumerate(sorted(found | {MARK}))}
        self.size = len(self.ids)  # the id after the last is the unknown letter
        self.longest = max(map(len, self.ids))
        heads = {p[:k] for p in self.ids for k in range(1, len(p) + 1)}
        inner = {h[:-1] for h in heads if len(h) > 1}
        state = {h: k for k, h in enumerate([*sorted(inner), *sorted(heads - inner)], 1)}  # 0: no piece begins so
        self.inner = len(inner)
        self.piece = np.full(len(state) + 1, -1, np.int32)
        self.piece[[state[p] for p in self.ids]] = list(self.ids.values())
        self.first = np.zeros(0x110000, np.int32)
        self.letter = np.zeros(0x110000, np.int16)
        later = sorted({h[-1] for h in heads if len(h) > 1})
        self.letter[[ord(c) for c in later]] = np.arange(1, len(later) + 1)
        self.next = np.zeros((self.inner + 1, len(later) + 1), np.int32)
        for h, k in state.items():
            if len(h) == 1:
                self.first[ord(h)] = k
            else:
                self.next[state[h[:-1]], self.letter[ord(h[-1])]] = k

    def arcs_from(self, code: np.ndarray, start: np.ndarray, left: np.ndarray) -> Iterator[tuple[int, np.ndarray | slice, np.ndarray]]:
        """Arcs that begin at code[start] where ``left`` letters remain: (length, which starts, pieces), by length.
        A letter that is no piece of its own has an arc of the unknown letter."""
        state = self.first[code[start]]
        piece = self.piece[state]
        yield 1, slice(None), np.where(piece < 0, self.size, piece)
        who = np.arange(len(start))
        for k in range(1, self.longest):
            on = np.flatnonzero((state > 0) & (state <= self.inner) & (left[who] > k))
            if not len(on):
                return
            who = who[on]
            state = self.next[state[on], self.letter[code[start[who] + k]]]
            piece = self.piece[state]
            hit = np.flatnonzero(piece >= 0)
            if len(hit):
                yield k + 1, who[hit], piece[hit]

    def log_likelihood(self, words: list[str], probs: np.ndarray) -> np.ndarray:
        """Log of the sum over all cuts, by word and language; ``probs`` (pieces x languages)."""
        sizes, code, at = _laid_out(words)
        order = np.argsort(-sizes, kind="stable")  # words still open at a position are the first so many
        size, at = sizes[order], at[order]
        slots = self.longest + 1
        ahead = np.zeros((slots, len(words), probs.shape[1]))
        ahead[0] = 1.0
        scale, out = np.zeros(ahead.shape[1:]), np.empty(ahead.shape[1:])
        for i in range(int(size[0]) if len(size) else 0):
            m = int(np.searchsorted(-size, -i, side="left"))
            here = ahead[i % slots, :m].copy()
            ahead[i % slots, :m] = 0.0
            if i and i % RESCALE == 0:
                scale[:m] += np.log(here)
                ahead[:, :m] /= here
                here[:] = 1.0
            for k, who, piece in self.arcs_from(code, at[:m] + i, size[:m] - i):
                ahead[(i + k) % slots, :m][who] += here[who] * probs[piece]
            done = slice(int(np.searchsorted(-size, -i - 1, side="left")), m)
            out[order[done]] = np.log(ahead[(i + 1) % slots, done]) + scale[done]
        return out

    def edges(self, words: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """(word, from, to, piece) of every arc, and the words' lengths."""
        sizes, code, at = _laid_out(words)
        word = np.repeat(np.arange(len(words)), sizes)
        place = np.arange(len(code)) - at[word]
        parts = [(word[who], place[who], place[who] + k, piece) for k, who, piece in self.arcs_from(code, np.arange(len(code)), sizes[word] - place)]
        w, i, j, p = (np.concatenate(x) for x in zip(*parts, strict=True)) if parts else (np.empty(0, np.int64),) * 4
        return w, i, j, p, sizes


def _laid_out(words: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Lengths, code points one after the other, and where each word begins; every word gets the mark."""
    marked = [MARK + w for w in words]
    sizes = np.fromiter(map(len, marked), np.int64, len(marked))
    return sizes, np.frombuffer("".join(marked).encode("utf-32-le", "surrogatepass"), "<u4"), np.cumsum(sizes) - sizes


def _sweep(log: np.ndarray, at: np.ndarray, to: np.ndarray, by: np.ndarray, p: np.ndarray) -> None:
    """log[to] = log-sum of log[at] + p, one value of ``by`` after the other; arcs come sorted by (by, to)."""
    cuts = np.flatnonzero(np.diff(by)) + 1
    for lo, hi in zip(np.r_[0, cuts], np.r_[cuts, len(by)], strict=True):
        first = np.flatnonzero(np.diff(to[lo:hi], prepend=-1))
        log[to[lo:hi][first]] = np.logaddexp.reduceat(log[at[lo:hi]] + p[lo:hi], first)


def shares(w: np.ndarray, i: np.ndarray, j: np.ndarray, p: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """Probability that a random cut of its word uses each arc; p: log probability of the arc. Logs all the way, so
    that any length is exact."""
    base = np.cumsum(sizes + 1) - sizes - 1
    a, b = base[w] + i, base[w] + j
    alpha, beta = np.full(int((sizes + 1).sum()), -np.inf), np.full(int((sizes + 1).sum()), -np.inf)
    alpha[base] = beta[base + sizes] = 0.0
    order = np.lexsort((b, j))
    _sweep(alpha, a[order], b[order], j[order], p[order])
    order = np.lexsort((a, -i))
    _sweep(beta, b[order], a[order], i[order], p[order])
    return np.exp(alpha[a] + p + beta[b] - alpha[base + sizes][w])


def words_of(text: str | None) -> list[str]:
    """Lower-cased whole letter runs; none if there is no letter (superscripts and the like are none)."""
    found = LETTERS.findall(text.lower()) if text else []
    return found if any(map(str.isalpha, found)) or any(c.isalpha() for x in found for c in x) else []


def _lattice(path: str, kept: dict[str, Lattice] = {}) -> Lattice:  # noqa: B006 - one per worker
    if path not in kept:
        kept[path] = Lattice(path)
    return kept[path]


def training_words(labelled: DataFrame) -> DataFrame:
    """(lang, word, n) of labelled rows (text, lang)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: Counter = Counter()

        def flush() -> pa.RecordBatch:
            keys = list(seen)
            out = pa.RecordBatch.from_arrays([pa.array([k[0] for k in keys], pa.string()), pa.array([k[1] for k in keys], pa.string()), pa.array([seen[k] for k in keys], pa.int64())], ["lang", "word", "n"])
            seen.clear()
            return out

        for batch in batches:
            for text, lang in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                seen.update((lang, w) for w in words_of(text))
            if len(seen) > 200_000:
                yield flush()
        yield flush()

    return labelled.select("text", "lang").mapInArrow(trimmed(run), "lang string, word string, n long").groupBy("lang", "word").agg(F.sum("n").alias("n"))


def _expected(counts: DataFrame, langs: list[str], probs: np.ndarray, path: str) -> np.ndarray:
    """One EM step: expected uses of each piece by language (pieces x languages), in units, the same in any order of rows."""
    shared = counts.sparkSession.sparkContext.broadcast(np.log(probs))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lattice, p, index = _lattice(path), shared.value, {x: k for k, x in enumerate(langs)}
        total = np.zeros(p.shape, np.int64)
        for batch in batches:
            for lo in range(0, batch.num_rows, 8192):
                part = batch.slice(lo, 8192)
                n = part.column(2).to_numpy()
                lang = np.array([index[x] for x in part.column(0).to_pylist()])
                w, i, j, piece, sizes = lattice.edges(part.column(1).to_pylist())
                used = shares(w, i, j, p[piece, lang[w]], sizes) * n[w]
                np.add.at(total, (piece, lang[w]), np.rint(used * UNIT).astype(np.int64))
        at = np.nonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(at[0]), pa.array(at[1]), pa.array(total[at])], ["piece", "lang", "uses"])

    rows = counts.select("lang", "word", "n").mapInArrow(trimmed(run), "piece long, lang long, uses long").groupBy("piece", "lang").agg(F.sum("uses").alias("uses")).toArrow()
    out = np.zeros(probs.shape)
    out[rows.column(0).to_numpy(), rows.column(1).to_numpy()] = rows.column(2).to_numpy() / UNIT
    return out


def fit(docs: DataFrame, path: str | None = None, rows_per_language: int = ROWS_PER_LANGUAGE) -> dict:
    """Model: languages, log priors, piece probabilities. Learns from (text, lang) of rows outside the held-out fold."""
    path = path or vocabulary_path()
    usable = docs.where((crc_mod("doc_id", 3) != 1) & F.col("lang").isNotNull() & F.col("text").isNotNull()).select("doc_id", "text", "lang")
    sizes = {r["lang"]: r["n"] for r in usable.groupBy("lang").agg(F.count("*").alias("n")).collect()}
    langs = sorted(sizes)
    if not langs:
        return {"langs": [], "prior": np.zeros(0), "probs": np.zeros((0, 0)), "path": path}
    share = F.create_map(*[x for k in langs for x in (F.lit(k), F.lit(min(1.0, rows_per_language / sizes[k])))])
    place = F.pmod(F.xxhash64("doc_id"), F.lit(1_000_003)) / 1_000_003
    counts = materialise(training_words(usable.where(place <= share[F.col("lang")])), "lang-words")
    lattice = _lattice(path)
    probs = np.full((lattice.size + 1, len(langs)), 1.0 / lattice.size)
    probs[-1] = UNKNOWN
    for _ in range(EM_ROUNDS):
        uses = _expected(counts, langs, probs, path) + SMOOTHING
        probs = uses / uses.sum(axis=0)
        probs[-1] = UNKNOWN
    release(counts)
    prior = np.array([sizes[k] for k in langs], float)
    return {"langs": langs, "prior": np.log(prior / prior.sum()), "probs": probs, "path": path}


def predict(docs: DataFrame, model: dict) -> DataFrame:
    """doc_id, held_out, lang_pred, score: one row per input row, from the text alone."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = shared.value
        lattice, langs, probs = _lattice(m["path"]), m["langs"], m["probs"]
        places: dict[str, int] = {}
        table = np.zeros((MEMO_WORDS, len(langs)))
        for batch in batches:
            for lo in range(0, batch.num_rows, 256):
                part = batch.slice(lo, 256)
                texts = [words_of(t) if langs else [] for t in part.column(2).to_pylist()]
                wanted = set().union(*texts)
                new = list(wanted - places.keys())
                if len(places) + len(new) > MEMO_WORDS:
                    places.clear()
                    new = list(wanted)
                    if len(new) > len(table):
                        table = np.zeros((len(new), len(langs)))
                for k in range(0, len(new), 16_384):
                    some = new[k : k + 16_384]
                    table[len(places) : len(places) + len(some)] = lattice.log_likelihood(some, probs)
                    places.update(zip(some, range(len(places), len(places) + len(some)), strict=True))
                names, scores = [], []
                for t in texts:
                    if not t:
                        names.append("und")
                        scores.append(0.0)
                        continue
                    total = table[np.fromiter(map(places.__getitem__, t), np.int64, len(t))].sum(axis=0) + m["prior"]
                    odds = np.exp(total - total.max())
                    best = int(odds.argmax())
                    names.append(langs[best])
                    scores.append(float(odds[best] / odds.sum()))
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), pa.array(names, pa.string()), pa.array(scores, pa.float64())], ["doc_id", "held_out", "lang_pred", "score"])

    slim = docs.select("doc_id", (crc_mod("doc_id", 3) == 1).alias("held_out"), "text")
    kind = slim.schema["doc_id"].dataType.simpleString()
    return slim.mapInArrow(trimmed(run), f"doc_id {kind}, held_out boolean, lang_pred string, score double")


def digest(docs: DataFrame) -> DataFrame:
    return predict(docs, fit(docs))
