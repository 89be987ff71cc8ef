"""Quality rules by line labelling: a linear-chain conditional random field marks lines content or boilerplate.

Each line of a text has features; Viterbi decoding gives the likeliest labels of the whole sequence, and the share of
characters in content lines decides whether the document is kept. The field is trained by its conditional likelihood
on a bounded sample of labelled documents (`MOST_LABELLED`, a documented parameter). Documents are labelled, lines are
not: at first a line has its document's label, but lines of good documents that recur in several documents or in their
own are boilerplate; then, `RELABELLED` times, the field is fitted and every document takes the labels that decoding
gives it, unless these contradict its own label by weight of characters. So labels change within documents and the moves
between labels are learned. The word and line rules that go before it (too few
words, too many repeated eight-word windows) are exact counts over whole texts, made for a batch of texts at once.

Cases: a null or empty text has no words and fails the base rules; a text of one line is a sequence of one; without
labels every line is content; ties in decoding go to content; repeated rows are alike; other columns are not read.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, functions as F, types as T

from walkpush.llm.common import annotate, prepare, table

MOST_LABELLED = 3000
STEPS = 150
RELABELLED = 2
#: Sampled documents in which a line recurs before it counts as furniture.
RECURS = 3
LEAST_SHARE = 0.5
LEAST_WORDS = 20
WINDOW = 8
#: Words that mark notices and page furniture.
FURNITURE = (b"copyright", b"licensed", b"license", b"cookie", b"cookies", b"subscribe", b"login", b"privacy", b"rights", b"terms", b"click", b"menu")
_SYMBOL = bytes(b"#*$%&|<>")
_UPPER = b"ABCDEFGHIJKLMNOPQRSTUVWXYZ"
_ALPHA = _UPPER + _UPPER.lower()
_F = 16


def line_features(lines: list[bytes]) -> np.ndarray:
    """[line, feature] of one text."""
    out = np.zeros((len(lines), _F), np.float32)
    seen: set[bytes] = set()
    for i, x in enumerate(lines):
        n = len(x)
        words = x.split()
        row = out[i]
        row[0] = 1
        if not words:
            row[1] = 1
            continue
        k = len(words)
        up = n - len(x.translate(None, _UPPER))
        letters = max(1, n - len(x.translate(None, _ALPHA)))
        marks = n - len(x.translate(None, _SYMBOL))
        row[2] = min(1.0, k / 20)
        row[3] = k < 4
        row[4] = up / letters
        row[5] = up > 0.5 * letters
        row[6] = min(1.0, marks / k)
        row[7] = marks > 0.3 * k
        row[8] = min(1.0, x.count(b"!") / k)
        row[9] = min(1.0, x.count(b"|") / k)
        row[10] = x.rstrip()[-1:] in (b".", b"?", b"!")
        row[11] = (n - len(x.translate(None, b"0123456789"))) / n
        row[12] = x in seen
        row[13] = len(set(words)) / k
        row[14] = any(w in x.lower() for w in FURNITURE)
        row[15] = min(1.0, (n - x.count(b" ")) / k / 12)
        seen.add(x)
    return out


class Field:
    """A two-label linear chain: label 1 is content. Weights [feature, 2] and transitions [2, 2]."""

    def __init__(self, weights: np.ndarray, moves: np.ndarray) -> None:
        self.weights, self.moves = weights, moves

    def viterbi(self, x: np.ndarray) -> np.ndarray:
        """Likeliest labels of a sequence; ties go to content."""
        s = (x @ self.weights).tolist()
        (m00, m01), (m10, m11) = self.moves.tolist()
        a, b = s[0]
        back = []
        for s0, s1 in s[1:]:
            p0, p1 = (1 if b + m10 >= a + m00 else 0), (1 if b + m11 >= a + m01 else 0)
            a, b = s0 + (b + m10 if p0 else a + m00), s1 + (b + m11 if p1 else a + m01)
            back.append((p0, p1))
        now = 1 if b >= a else 0
        labels = [now]
        for p in reversed(back):
            now = p[now]
            labels.append(now)
        return np.array(labels[::-1])


def fit_field(sequences: list[np.ndarray], labels: list[np.ndarray], steps: int = STEPS) -> Field:
    """Maximum conditional likelihood by Adam; labels has an array of line labels for each sequence. Sequences with more content weigh as much as the others."""
    size = np.array([len(x) for x in sequences])
    mostly = np.array([2 * int(y.sum()) >= len(y) for y in labels])
    share = np.where(mostly, 0.5 / max(1, mostly.sum()), 0.5 / max(1, (~mostly).sum()))
    emit_gold, move_gold = np.zeros((_F, 2)), np.zeros((2, 2))
    for x, y, weight in zip(sequences, labels, share.tolist(), strict=True):
        emit_gold[:, 1] += weight * x[y == 1].sum(axis=0, dtype=float)
        emit_gold[:, 0] += weight * x[y == 0].sum(axis=0, dtype=float)
        if len(y) > 1:
            move_gold += weight * np.bincount(2 * y[:-1] + y[1:], minlength=4).reshape(2, 2)
    groups = [(_padded([sequences[i] for i in own]), size[own], share[own]) for own in _by_length(size)]
    w, m = np.zeros((_F, 2)), np.zeros((2, 2))
    state = [np.zeros_like(v) for v in (w, m, w, m)]
    for step in range(1, steps + 1):
        found = [_expected(x, n, own, w, m) for x, n, own in groups]
        grads = (emit_gold - sum(a for a, _ in found) - 1e-4 * w, move_gold - sum(b for _, b in found) - 1e-4 * m)
        for k, (v, g) in enumerate(zip((w, m), grads, strict=True)):
            state[k] = 0.9 * state[k] + 0.1 * g
            state[k + 2] = 0.99 * state[k + 2] + 0.01 * g * g
            v += 0.1 * state[k] / (1 - 0.9**step) / (np.sqrt(state[k + 2] / (1 - 0.99**step)) + 1e-8)
    return Field(w, m)


def _by_length(size: np.ndarray) -> list[np.ndarray]:
    """Sequences of like length together: a group's longest has fewer than twice the lines of its shortest."""
    kind = np.frexp(size)[1]
    return [np.flatnonzero(kind == k) for k in np.unique(kind)]


def _padded(sequences: list[np.ndarray]) -> np.ndarray:
    x = np.zeros((len(sequences), max(map(len, sequences)), _F))
    for i, own in enumerate(sequences):
        x[i, : len(own)] = own
    return x


def _expected(x: np.ndarray, size: np.ndarray, share: np.ndarray, w: np.ndarray, m: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Expected counts of (feature, label) and of moves between labels in padded sequences."""
    top = x.shape[1]
    inside = np.arange(top)[None] < size[:, None]
    s = x @ w
    alpha = np.zeros((len(x), top, 2))
    beta = np.zeros((len(x), top, 2))
    alpha[:, 0] = s[:, 0]
    for t in range(1, top):
        new = s[:, t] + np.logaddexp(alpha[:, t - 1, :1] + m[0], alpha[:, t - 1, 1:] + m[1])
        alpha[:, t] = np.where(inside[:, t, None], new, alpha[:, t - 1])
    for t in range(top - 2, -1, -1):
        ahead = s[:, t + 1] + beta[:, t + 1]
        new = np.logaddexp(m[:, 0][None] + ahead[:, :1], m[:, 1][None] + ahead[:, 1:])
        beta[:, t] = np.where(inside[:, t + 1, None], new, 0)
    z = np.logaddexp(alpha[:, -1, 0], alpha[:, -1, 1])
    node = np.where(inside[:, :, None], np.exp(np.minimum(alpha + beta - z[:, None, None], 0)), 0)
    edge = np.exp(np.minimum(alpha[:, :-1, :, None] + m + (s + beta)[:, 1:, None, :] - z[:, None, None, None], 0)) * inside[:, 1:, None, None]
    return np.einsum("itf,itc,i->fc", x, node, share), np.einsum("itcd,i->cd", edge, share)


def content_share(text: bytes, field: Field | None) -> float:
    """Share of the non-space characters (bytes) that stand in content lines."""
    lines = text.split(b"\n")
    if field is None:
        return 1.0
    weight = np.array([len(x) - x.count(b" ") for x in lines], float)
    return float(weight[field.viterbi(line_features(lines)) == 1].sum() / max(1.0, weight.sum()))


def base_counts(texts: list[bytes | None], window: int = WINDOW) -> list[tuple[int, int, int, int, int]]:
    """n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words of each text; exact."""
    split = [t.split() if t else [] for t in texts]
    n = np.array([len(w) for w in split])
    repeats = _repeat_words(split, n, window)
    out = []
    for t, k, r in zip(texts, n.tolist(), repeats.tolist(), strict=True):
        if not t:
            out.append((0, 0, 0, 0, 0))
            continue
        h = np.bincount(np.frombuffer(t, np.uint8), minlength=256)
        chars = len(t) - int(h[0x80:0xC0].sum()) - int(h[9:14].sum()) - int(h[32])
        lines = [x for x in t.split(b"\n") if x.split(None, 1)]
        out.append((k, chars, int(h[list(_SYMBOL)].sum()), len(lines) - len(set(lines)), r))
    return out


def _repeat_words(split: list[list[bytes]], n: np.ndarray, window: int) -> np.ndarray:
    """Words of each text inside windows found twice or more in it; windows are told apart by exact codes, built by doubling."""
    total = int(n.sum())
    result = np.zeros(len(split), np.int64)
    if total < window:
        return result
    code = pd.factorize(np.array([w for own in split for w in own], dtype=object))[0].astype(np.int64)
    width = 1
    while width < window:
        code = pd.factorize(code[: len(code) - width] * (code.max() + 1) + code[width:])[0].astype(np.int64)
        width *= 2
    doc = np.repeat(np.arange(len(split)), n)
    at = np.flatnonzero(doc[: total - window + 1] == doc[window - 1 :])
    if not len(at):
        return result
    kind = pd.factorize(code[at] * len(split) + doc[at])[0]
    twice = at[np.bincount(kind)[kind] > 1]
    step = np.zeros(total + 1, np.int64)
    np.add.at(step, twice, 1)
    np.add.at(step, twice + window, -1)
    np.add.at(result, doc[np.cumsum(step)[:-1] > 0], 1)
    return result


def first_labels(sequences: list[np.ndarray], names: list[list[int]], quality: list[int]) -> list[np.ndarray]:
    """Line labels to begin with: the document's, but boilerplate where a line of a good document recurs."""
    from collections import Counter

    documents = Counter(n for own in names for n in set(own))
    out = []
    for x, own, y in zip(sequences, names, quality, strict=True):
        recurs = np.array([documents[n] >= RECURS for n in own], bool) | (x[:, 12] > 0)
        out.append(np.where(recurs & (x[:, 1] == 0), 0, y) if y else np.zeros(len(x), np.int64))
    return out


def relabelled(field: Field, x: np.ndarray, was: np.ndarray, weight: np.ndarray, quality: int) -> np.ndarray:
    """The decoded labels where the share of characters they call content agrees with the document's label, else those it had."""
    y = field.viterbi(x)
    share = weight[y == 1].sum() / max(1.0, weight.sum())
    return y if (share >= LEAST_SHARE) == bool(quality) else was


def trained(sequences: list[np.ndarray], names: list[list[int]], weights: list[np.ndarray], quality: list[int]) -> Field:
    """The field of labelled documents: fitted to line labels, which it then mends."""
    labels = first_labels(sequences, names, quality)
    field = fit_field(sequences, labels)
    for _ in range(RELABELLED):
        labels = [relabelled(field, x, y, w, q) for x, y, w, q in zip(sequences, labels, weights, quality, strict=True)]
        field = fit_field(sequences, labels)
    return field


def learn(docs: DataFrame, labels: DataFrame, most: int = MOST_LABELLED) -> Field | None:
    """The field from docs (doc_id, text) and labels (doc_id, quality)."""
    known = labels.where("quality is not null").select("doc_id", F.col("quality").cast("int").alias("y"))
    sizes = {r["y"]: r["n"] for r in known.groupBy("y").agg(F.count(F.lit(1)).alias("n")).collect()}
    if not sizes.get(0) or not sizes.get(1):
        return None
    draw = F.pmod(F.xxhash64(F.col("doc_id"), F.lit(29)), F.lit(1 << 30)) / F.lit(float(1 << 30))
    rate = F.when(F.col("y") == 0, most / 2 / sizes[0]).otherwise(most / 2 / sizes[1])
    drawn = known.where(draw < rate)
    sample = docs.select("doc_id", "text").join(F.broadcast(drawn), "doc_id")

    def make():
        def rows(texts):
            split = [(t or b"").split(b"\n") for t in texts]
            name = lambda x: int.from_bytes(hashlib.blake2b(x, digest_size=8).digest(), "little", signed=True)
            size = lambda x: len(x) - x.count(b" ")
            return [[line_features(own).tobytes() for own in split], [[name(x) for x in own] for own in split], [[size(x) for x in own] for own in split]]

        return rows

    lists = T.ArrayType(T.LongType())
    got = sorted(annotate(sample, ["doc_id", "y"], "text", [("x", T.BinaryType()), ("names", lists), ("sizes", lists)], make).collect(), key=lambda r: (r["doc_id"], r["y"], r["x"]))
    if len({r["y"] for r in got}) < 2:
        return None
    sequences = [np.frombuffer(r["x"], np.float32).reshape(-1, _F) for r in got]
    return trained(sequences, [r["names"] for r in got], [np.array(r["sizes"], float) for r in got], [r["y"] for r in got])


def judged(docs: DataFrame, labels: DataFrame, keep: list[str]) -> DataFrame:
    """`keep` columns of docs, the base counts, base_failed, content_share and kept."""
    spark = prepare(docs.sparkSession)
    field = spark.sparkContext.broadcast(learn(docs, labels))
    out = [(x, T.LongType()) for x in ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")]
    out += [("base_failed", T.BooleanType()), ("content_share", T.DoubleType()), ("kept", T.BooleanType())]

    def make():
        def rows(texts):
            made = []
            for t, base in zip(texts, base_counts(texts), strict=True):
                failed = base[0] < LEAST_WORDS or 100 * base[4] > 30 * base[0]
                share = content_share(t or b"", field.value)
                made.append((*base, failed, share, not failed and share >= LEAST_SHARE))
            return [list(c) for c in zip(*made, strict=True)] if made else [[] for _ in out]

        return rows

    return annotate(docs, keep, "text", out, make)


def op5_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return judged(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"), ["doc_id"])
