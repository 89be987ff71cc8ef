"""Language identification by segmentation-marginalised unigrams over a fixed public vocabulary.

Each learned language has a probability for every piece of the vocabulary (byte pieces included, so any text has
one). A word's probability is the sum over all its segmentations into pieces, by a forward algorithm; a text's is the
product over its words. Piece probabilities come from expectation-maximisation (forward-backward expected counts) on
the word counts of a sample of at most `MOST_TRAINING_DOCS` training documents a language, drawn by a hash of
doc_id; the bound is the documented parameter. Scoring reads whole texts, map-only: each worker keeps the vectors of
words it has met (bounded cache) and runs the forward algorithm for many new words at once.

Words are runs of ASCII letters and non-ASCII bytes of the lower-cased text. Cases: a null text, an empty one or one
without a letter is `und` with score 0; rows without lang are not learned from; if nothing can be learned every
document is `und`; ties go to the first language in order; repeated rows are alike; other columns are not read.
"""

from __future__ import annotations

import hashlib
import re
from collections import Counter

import numpy as np
import pandas as pd
import pyarrow as pa
import regex
from pyspark.sql import DataFrame, SparkSession, functions as F, types as T

from walkpush.llm.common import annotate, at_work, crc_mod, prepare, table, where_verdict

#: A Poisson bound: documents of a language are drawn at the rate that makes so many of them expected.
MOST_TRAINING_DOCS = 600
ROUNDS = 4
#: Added to the expected count of every piece.
SMOOTHING = 0.02
#: Words of more characters than this are fitted by sums of logarithms, since products of their pieces leave the doubles.
LONG_WORD = 60
MOST_CACHED = 500_000
LEAST_SCORE = 0.5
_LETTER = regex.compile(r"\p{L}")
_WORD = bytes(b if b >= 0x80 or chr(b).isalpha() else 0x20 for b in range(256))


def pieces_of(path: str | None = None) -> list[str]:
    """The pieces of a SentencePiece vocabulary file, by id."""
    from walkpush import _tokenizer_assets
    import sentencepiece

    sp = sentencepiece.SentencePieceProcessor(model_file=path or _tokenizer_assets.path("piece_bpe_32k.model"))
    return [sp.id_to_piece(i) for i in range(sp.get_piece_size())]


def split_words(text: str) -> list[bytes]:
    return text.lower().encode().translate(_WORD).split()


class Lattice:
    """The segmentations of words into pieces."""

    def __init__(self, pieces: list[str]) -> None:
        self.none = len(pieces)
        self.ids = {p: i for i, p in enumerate(pieces) if not re.fullmatch("<.*>", p)}
        self.longest = max(map(len, self.ids), default=1)
        self.begun = {p[:k] for p in self.ids for k in range(1, len(p) + 1)}
        self.bytes_ = [0] * 256
        for i, p in enumerate(pieces):
            if m := re.fullmatch("<0x([0-9A-F]{2})>", p):
                self.bytes_[int(m[1], 16)] = i

    def edges(self, words: list[str], n: int) -> tuple[np.ndarray, dict[int, list[int]]]:
        """Piece ids [word, end, length - 1] of words padded to n characters; for uncovered characters the byte ids."""
        found = np.full((len(words), n + 1, self.longest), self.none, np.int32)
        get, begun, extra = self.ids.get, self.begun, {}
        w_, e_, k_, p_ = [], [], [], []
        for w, word in enumerate(words):
            size = len(word)
            for i in range(size):
                for k in range(1, min(self.longest, size - i) + 1):
                    part = word[i : i + k]
                    if k > 1 and part not in begun:
                        break
                    p = get(part)
                    if p is not None:
                        w_.append(w)
                        e_.append(i + k)
                        k_.append(k - 1)
                        p_.append(p)
                    elif k == 1:
                        fall = extra.setdefault(ord(word[i]), -len(extra) - 1)
                        w_.append(w)
                        e_.append(i + 1)
                        k_.append(0)
                        p_.append(fall)
        found[w_, e_, k_] = p_
        return found, {fall: [self.bytes_[b] for b in chr(c).encode()] for c, fall in extra.items()}


def _weights(p: np.ndarray, extra: dict[int, list[int]]) -> np.ndarray:
    """Piece probabilities [piece, language], a zero row for no piece, then rows for byte fallback, reached from the end."""
    rows = [np.prod(p[ids], axis=0) for _, ids in sorted(extra.items())]  # -m ... -1
    return np.concatenate([p, np.zeros((1, p.shape[1])), *[r[None] for r in rows]])


def _buckets(words: list[str]):
    """Indexes of words of like length, in blocks of bounded size, with the padded length."""
    sizes = np.array([len(w) for w in words])
    order = np.argsort(sizes, kind="stable")
    i = 0
    while i < len(order):
        least = sizes[order[i]]
        top = max(8, int(least * 1.25) + 1)
        most = max(1, 300_000 // (top + 1))
        j = i
        while j < len(order) and j - i < most and sizes[order[j]] <= top:
            j += 1
        yield order[i:j], int(sizes[order[j - 1]])
        i = j


def forward(lattice: Lattice, words: list[str], p: np.ndarray) -> np.ndarray:
    """log probability [word, language]; values are rescaled as they go, so long words do not underflow."""
    out = np.zeros((len(words), p.shape[1]))
    for index, n in _buckets(words):
        own = [words[i] for i in index]
        edges, extra = lattice.edges(own, n)
        w = _weights(p, extra)
        size = np.array([len(x) for x in own])
        alpha = np.zeros((n + 1, len(own), p.shape[1]))
        alpha[0] = 1
        scale, done = np.zeros((len(own), p.shape[1])), np.zeros((len(own), p.shape[1]))
        for j in range(1, n + 1):
            for k in range(1, min(j, lattice.longest) + 1):
                ids = edges[:, j, k - 1]
                if (ids != lattice.none).any():
                    alpha[j] += alpha[j - k] * w[ids]
            if at := (size == j).any():
                end = size == j
                done[end] = np.log(np.maximum(alpha[j][end], 1e-300)) + scale[end]
            if j % 8 == 0:
                top = np.maximum(alpha[max(0, j - lattice.longest) : j + 1].max(axis=0), 1e-300)
                alpha[max(0, j - lattice.longest) : j + 1] /= top
                scale += np.log(top)
        done[size == 0] = 0
        out[index] = done
    return out


def expected(lattice: Lattice, words: list[str], counts: np.ndarray, p: np.ndarray) -> np.ndarray:
    """Expected piece counts of one language under p [piece]: forward-backward, over all words."""
    total = np.zeros(len(p))
    sizes = np.array([len(w) for w in words], np.int64)
    for own_, logs in ((np.flatnonzero((sizes > 0) & (sizes <= LONG_WORD)), False), (np.flatnonzero(sizes > LONG_WORD), True)):
        if len(own_):
            _expected([words[i] for i in own_], counts[own_], lattice, p, total, logs)
    return total


def _expected(words: list[str], counts: np.ndarray, lattice: Lattice, p: np.ndarray, total: np.ndarray, logs: bool) -> None:
    """Adds the expected counts of words to `total`; with `logs` sums are of logarithms."""
    plus, times, none, one = (np.logaddexp, np.add, -np.inf, 0.0) if logs else (np.add, np.multiply, 0.0, 1.0)
    for index, n in _buckets(words):
        own = [words[i] for i in index]
        edges, extra = lattice.edges(own, n)
        w = _weights(p[:, None], extra)[:, 0]
        if logs:
            with np.errstate(divide="ignore"):
                w = np.log(w)
        size = np.array([len(x) for x in own])
        alpha, beta = np.full((n + 1, len(own)), none), np.full((n + 1, len(own)), none)
        alpha[0] = one
        reach = [[k for k in range(1, min(j, lattice.longest) + 1) if (edges[:, j, k - 1] != lattice.none).any()] for j in range(n + 1)]
        for j in range(1, n + 1):
            for k in reach[j]:
                alpha[j] = plus(alpha[j], times(alpha[j - k], w[edges[:, j, k - 1]]))
        beta[size, np.arange(len(own))] = one
        for j in range(n, 0, -1):
            for k in reach[j]:
                beta[j - k] = plus(beta[j - k], times(beta[j], w[edges[:, j, k - 1]]))
        z = alpha[size, np.arange(len(own))]
        for j in range(1, n + 1):
            for k in reach[j]:
                ids = edges[:, j, k - 1]
                use = ids != lattice.none
                if logs:
                    share = np.exp(alpha[j - k] + w[ids] + beta[j] - z) * counts[index]
                else:
                    share = alpha[j - k] * w[ids] * beta[j] / np.maximum(z, 1e-300) * counts[index]
                ids, share = ids[use], share[use]
                plain = ids >= 0
                total += np.bincount(ids[plain], share[plain], minlength=len(p))
                for fall in np.unique(ids[~plain]):
                    for b in extra[int(fall)]:
                        total[b] += share[ids == fall].sum()


def fit(pieces: list[str], words: list[str], counts: np.ndarray) -> np.ndarray:
    """One language's piece probabilities."""
    lattice, p = Lattice(pieces), np.full(len(pieces), 1 / len(pieces))
    for _ in range(ROUNDS):
        c = expected(lattice, words, counts, p) + SMOOTHING
        p = c / c.sum()
    return p


def learn(docs: DataFrame, pieces: list[str], most: int = MOST_TRAINING_DOCS) -> tuple[list[str], np.ndarray]:
    """Languages in order and their piece probabilities [piece, language] from doc_id, text and lang."""
    spark = prepare(docs.sparkSession)
    known = docs.where("lang is not null and text is not null").select("doc_id", "text", "lang")
    sizes = {r["lang"]: r["n"] for r in known.groupBy("lang").agg(F.count(F.lit(1)).alias("n")).collect()}
    if not sizes:
        return [], np.zeros((len(pieces), 0))
    rate = F.create_map(*[F.lit(x) for k, n in sizes.items() for x in (k, min(1.0, most / n))])[F.col("lang")]
    draw = F.pmod(F.xxhash64(F.coalesce(F.col("doc_id"), F.lit(0)), F.lit(17)), F.lit(1 << 30)) / F.lit(float(1 << 30))
    sample = known.where(draw < rate)
    counted = T.StructType([T.StructField("lang", T.StringType()), T.StructField("word", T.StringType()), T.StructField("n", T.LongType())])

    def count(batches):
        for b in batches:
            got = {}
            for text, lang in zip(b.column(1).to_pylist(), b.column(2).to_pylist(), strict=True):
                got.setdefault(lang, Counter()).update(split_words(text))
            rows = [(lang, w.decode(), n) for lang, c in got.items() for w, n in c.items()]
            yield pa.RecordBatch.from_pandas(pd.DataFrame(rows, columns=["lang", "word", "n"]), schema=pa.schema([("lang", pa.string()), ("word", pa.string()), ("n", pa.int64())]), preserve_index=False)

    shared = spark.sparkContext.broadcast(pieces)
    fitted = T.StructType([T.StructField("lang", T.StringType()), T.StructField("p", T.BinaryType())])

    def one(frame: pd.DataFrame) -> pd.DataFrame:
        own = frame.groupby("word", sort=True)["n"].sum()
        p = fit(shared.value, ["▁" + w for w in own.index], own.to_numpy().astype(float))
        return pd.DataFrame({"lang": [frame["lang"].iloc[0]], "p": [p.tobytes()]})

    rows = sorted(sample.mapInArrow(count, counted).groupBy("lang", "word").agg(F.sum("n").alias("n")).groupBy("lang").applyInPandas(one, fitted).collect())
    return [r["lang"] for r in rows], np.stack([np.frombuffer(r["p"]) for r in rows], axis=1) if rows else np.zeros((len(pieces), 0))


class Identifier:
    """Scores texts; keeps the vectors of words met, at most MOST_CACHED."""

    def __init__(self, pieces: list[str], names: list[str], p: np.ndarray) -> None:
        self.lattice, self.names, self.p = Lattice(pieces), names, p
        self._forget()

    def _forget(self) -> None:
        self.at: dict[bytes, int] = {}
        self.vectors = np.zeros((1 << 16, len(self.names)), np.float32)

    def __call__(self, texts: list[bytes | None]) -> tuple[list[str], list[float]]:
        known = [t is not None and bool(self.names) and _LETTER.search(s := t.decode()) is not None for t in texts]
        words = [split_words(t.decode()) if k else [] for t, k in zip(texts, known, strict=True)]
        if len(self.at) > MOST_CACHED:
            self._forget()
        at = self.at
        new = list({w for own in words for w in own if w not in at})
        if new:
            got = forward(self.lattice, ["▁" + w.decode() for w in new], self.p)
            first = len(at)
            while first + len(new) > len(self.vectors):
                self.vectors = np.concatenate([self.vectors, np.zeros_like(self.vectors)])
            self.vectors[first : first + len(new)] = got
            at.update(zip(new, range(first, first + len(new)), strict=True))
        names, scores = [], []
        for own, k in zip(words, known, strict=True):
            if not k:
                names.append("und")
                scores.append(0.0)
                continue
            total = self.vectors[[at[w] for w in own]].sum(axis=0, dtype=np.float64)
            best = int(total.argmax())
            names.append(self.names[best])
            scores.append(float(1 / np.exp(total - total[best]).sum()))
        return names, scores


def _identifier(shared) -> Identifier:
    key, pieces, names, p = shared.value
    return at_work(("identifier", key), lambda: Identifier(pieces, names, p))


def _model(docs: DataFrame, path: str | None):
    pieces = pieces_of(path)
    names, p = learn(docs, pieces)
    key = hashlib.sha256(p.tobytes() + repr(names).encode()).hexdigest()
    return docs.sparkSession.sparkContext.broadcast((key, pieces, names, p))


def languages(docs: DataFrame, training: DataFrame, keep: list[str], path: str | None = None) -> DataFrame:
    """`keep` columns of docs, lang_pred and score; learned from `training`."""
    shared = _model(training, path)
    return annotate(docs, keep, "text", [("lang_pred", T.StringType()), ("score", T.DoubleType())], lambda: lambda texts: list(_identifier(shared)(texts)))


def identified_only(docs: DataFrame, path: str | None = None, least: float = LEAST_SCORE) -> DataFrame:
    """The documents, all columns, whose language is recognised with at least this posterior."""
    shared = _model(docs.where(crc_mod("doc_id", 4) != 2), path)

    def make():
        def rows(texts):
            names, scores = _identifier(shared)(texts)
            return [[n != "und" and s >= least for n, s in zip(names, scores, strict=True)]]

        return rows

    return where_verdict(docs, "text", "identified", make)


def op4_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    found = languages(docs.select("doc_id", "text"), docs.where(crc_mod("doc_id", 4) != 2), ["doc_id"])
    return found.select("doc_id", (crc_mod("doc_id", 4) == 2).alias("held_out"), "lang_pred", "score")
