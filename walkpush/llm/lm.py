"""Language-model scores by a weighted backoff automaton over smoothed n-grams.

Model. With h a history of at most order - 1 symbols (a start mark stands before a text's first word) and k a constant,

    p(w | h) = (c(h w) + k p(w | h')) / (c(h) + k),    p(w) = (c(w) + a) / (N + a (V + 1)),

h' being h without its first symbol: Dirichlet smoothing, a proper distribution at every order. As an automaton: a state
for each history seen in training, the empty one the root; an arc for each n-gram seen, from its history's state to that of
the longest history seen that ends it, weighing log p; a failure arc from h to h' weighing log(k / (c(h) + k)). A text is
read once from left to right: the state is carried, the arc taken where there is one, else failure arcs are followed and
their weights added. The state depends on the last order - 1 symbols only, so a long text is read in stretches of
`STRETCH` tokens, each of which first reads the order - 1 tokens before it; all stretches of a block advance side by side.

At scale. Counts of all training texts are gathered, none pruned. Texts are dealt by a hash into blocks of about
`BLOCK_BYTES`; each block sends its distinct n-grams with its own training counts, packed, a row for each part of the
names; a part adds up the counts of all blocks and returns those that differ from a block's own (an n-gram seen in one
block only does not). A block then holds the part of the automaton that its texts can reach, and scores them. An n-gram
counts once a block, so a frequent one is no hot key, and memory is bounded by the block and the part. Texts shuffle once
(the exchange is reused). A part knows how many tokens and different words of training texts are its own and tells each
block, which adds up N and V; a first pass sums the texts' bytes only. Rows sent are blocks times parts.

Words are told apart by the part's bits and 104 more, n-grams of several words by the bits that packing keeps. Cases: a null or empty text is the end token alone; ties and
repeated rows are alike (each counts); a null doc_id is hashed as the empty text; without training texts N = V = 0 and
the base score is log10(1) a token; other columns are not read.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark.sql import DataFrame, SparkSession, functions as F, types as T

from walkpush.llm.common import crc_mod, prepare, rest, size_of, table
from walkpush.llm.packing import block_of, dealt as dealt_out, differences, keys, pack, unpack

ORDER = 3
#: Tokens of a text that are read one after the other in one go.
STRETCH = 256
ADDED = 0.1
#: The constant k.
PRIOR = 20.0
BLOCK_BYTES = 6 << 20
#: Blocks that a task takes one after the other, at most.
BLOCKS_A_TASK = 16
#: Text bytes whose names meet in one part.
BYTES_A_PART = 16 << 20
#: The end token and the start mark, which no word equals.
END, START = b"", b" "
_MIX = np.uint64(0x9E3779B97F4A7C15)


def tokens_of(text: bytes | None) -> list[bytes]:
    return [*(text.lower().split() if text else ()), END]


def split_words(texts: list[bytes | None]) -> tuple[list[bytes], np.ndarray, np.ndarray]:
    """Distinct words, the words of all texts as numbers of these, and how many each text has."""
    lists = pc.ascii_split_whitespace(pa.array([t.lower() if t else b"" for t in texts], pa.binary()).cast(pa.large_string()))
    words = lists.flatten()
    real = pc.not_equal(words, "")
    count = pc.list_value_length(lists).to_numpy()
    owner = np.repeat(np.arange(len(texts)), count)[real.to_numpy(zero_copy_only=False)]
    kinds = words.filter(real).dictionary_encode()
    return kinds.dictionary.cast(pa.large_binary()).to_pylist(), kinds.indices.to_numpy().astype(np.int64), np.bincount(owner, minlength=len(texts))


def word_hash(word: bytes) -> int:
    return xxhash.xxh64_intdigest(word, 11)


def word_check(word: bytes) -> int:
    """A second hash, which tells apart words that share the first."""
    return xxhash.xxh64_intdigest(word, 12)


def _joined(left: np.ndarray, right: np.ndarray) -> np.ndarray:
    """The name of an n-gram from those of its history and its last word."""
    x = (left ^ (left >> np.uint64(29))) * _MIX + right
    x = (x ^ (x >> np.uint64(32))) * np.uint64(0xD6E8FEB86659FD93)
    return x ^ (x >> np.uint64(32))


class Grams:
    """The n-grams of a block of texts up to an order.

    Level k holds a code for the k-gram that ends at each position (-1 where the text has begun less than k symbols
    ago), the names of the codes, and for each code that of its history.
    """

    def __init__(self, texts: list[bytes | None], order: int = ORDER) -> None:
        words, code, per_text = split_words(texts)
        self.sizes = per_text + 1
        self.owner = np.repeat(np.arange(len(texts)), self.sizes + 1)
        self.first = np.zeros(len(self.owner), bool)  # the start marks
        ends = np.cumsum(self.sizes + 1)
        self.first[ends - self.sizes - 1] = True
        flat = np.zeros(len(self.owner), np.int64)  # code 0 starts a text, code 1 ends it
        flat[ends - 1] = 1
        inner = ~self.first
        inner[ends - 1] = False
        flat[inner] = code + 2
        self.codes = [flat]
        symbols = (START, END, *words)
        self.names = [np.fromiter(map(word_hash, symbols), np.uint64, len(symbols))]
        self.check = np.fromiter(map(word_check, symbols), np.uint64, len(symbols))
        #: For each code that of its history (one level lower) and that of its last symbol.
        self.history, self.last = [np.zeros(len(symbols), np.int64)], [np.arange(len(symbols))]
        for _ in range(1, order):
            low, word = self.codes[-1], self.codes[0]
            left = np.concatenate(([-1], low[:-1])) if len(low) else low
            left = np.where(self.first, -1, left)
            ok = left >= 0
            here = np.full(len(word), -1, np.int64)
            kind, pairs = pd.factorize(left[ok] * max(1, len(self.names[0])) + word[ok])
            here[ok] = kind
            self.codes.append(here)
            past, last = pairs // max(1, len(self.names[0])), pairs % max(1, len(self.names[0]))
            self.names.append(_joined(self.names[-1][past], self.names[0][last]))
            self.history.append(past)
            self.last.append(last)

    def counts(self, training: np.ndarray) -> list[np.ndarray]:
        """Occurrences of each code in the training texts; the start mark counts too, once a text."""
        use = training[self.owner] if len(self.owner) else np.zeros(0, bool)
        return [np.bincount(c[use & (c >= 0)], minlength=len(n)) for c, n in zip(self.codes, self.names, strict=True)]


class Automaton:
    """States, arcs and failure arcs for the n-grams of a block, given corpus counts of each level, as arrays.

    fail, fail_weight: by state. arcs: sorted keys state * words + word, with weight and target.
    """

    def __init__(self, grams: Grams, counts: list[np.ndarray], total: int, distinct: int, prior: float = PRIOR, added: float = ADDED) -> None:
        self.grams, order, self.words = grams, len(counts), len(counts[0])
        p = (counts[0] + added) / (total + added * (distinct + 1))
        self.base = np.log10(p)
        suffix = [None, *[suffix_codes(grams, k) for k in range(1, order)]]
        #: By length of a history and code: its state, -1 where training has not seen it. The root is state 0.
        states, n = [], 1
        for k in range(order - 1):
            seen = (counts[k] > 0) & (grams.last[k] != 1)  # nothing follows the end
            own = np.where(seen, n + np.cumsum(seen) - 1, -1)
            states.append(own)
            n += int(seen.sum())
        self.fail, self.fail_weight = np.zeros(n, np.int64), np.zeros(n)
        for k, own in enumerate(states):
            at = np.flatnonzero(own >= 0)
            self.fail[own[at]] = states[k - 1][suffix[k][at]] if k else 0
            self.fail_weight[own[at]] = np.log10(prior / (counts[k][at] + prior))
        keys, weights, targets = [], [], []
        for k in range(order):
            if k:
                p = (counts[k] + prior * p[suffix[k]]) / (counts[k - 1][grams.history[k]] + prior)
            at = np.flatnonzero(counts[k] > 0) if k else np.arange(self.words)
            source = states[k - 1][grams.history[k][at]] if k else np.zeros(len(at), np.int64)
            if k < order - 1:
                to = np.maximum(states[k][at], 0)
            else:
                to = np.maximum(states[k - 1][suffix[k][at]], 0) if k else np.zeros(len(at), np.int64)
            keys.append(source * self.words + grams.last[k][at])
            weights.append(np.log10(p[at]))
            targets.append(to)
        by = np.argsort(np.concatenate(keys))  # no key occurs twice
        self.arcs, self.weight, self.target = (np.concatenate(x)[by] for x in (keys, weights, targets))
        self.start = int(max(states[0][0], 0)) if states else 0
        self.reach = order - 1

    def step(self, state: np.ndarray, word: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(state, weight) after reading a word in each of some states: failure arcs until there is an arc."""
        weight, out = np.zeros(len(state)), np.zeros(len(state), np.int64)
        left = np.arange(len(state))
        while len(left):
            at, here = word[left], state[left]  # the root has an arc for each word, in their order
            inner = np.flatnonzero(here)
            hit = np.ones(len(left), bool)
            if len(inner):
                key = here[inner] * self.words + at[inner]
                found = np.minimum(np.searchsorted(self.arcs, key), len(self.arcs) - 1)
                hit[inner] = self.arcs[found] == key
                at[inner] = found
            own = left[hit]
            weight[own] += self.weight[at[hit]]
            out[own] = self.target[at[hit]]
            left = left[~hit]
            weight[left] += self.fail_weight[state[left]]
            state = state.copy() if len(left) else state
            state[left] = self.fail[state[left]]
        return out, weight

    def read(self) -> tuple[np.ndarray, np.ndarray]:
        """log10 probability and base score of each text, from left to right."""
        g, word, n = self.grams, self.grams.codes[0], len(self.grams.sizes)
        heads = np.flatnonzero(g.first) + 1
        several = -(-g.sizes // STRETCH)
        text = np.repeat(np.arange(n), several)
        nth = np.arange(len(text)) - np.repeat(np.cumsum(several) - several, several)
        begin = nth * STRETCH
        warm = np.minimum(begin, self.reach)  # tokens read before a stretch, to come to its state
        size = np.minimum(STRETCH, g.sizes[text] - begin) + warm
        by = np.argsort(-size, kind="stable")
        text, warm, size = text[by], warm[by], size[by]
        at = heads[text] + begin[by] - warm
        state = np.where(begin[by] <= self.reach, self.start, 0)
        total = np.zeros(n)
        live = len(size)
        for t in range(int(size[0]) if len(size) else 0):
            live = np.searchsorted(-size[:live], -t, "left")
            state[:live], weight = self.step(state[:live], word[at[:live] + t])
            total += np.bincount(text[:live], np.where(warm[:live] <= t, weight, 0.0), n)
        inner = np.flatnonzero(~g.first)
        return total, np.bincount(g.owner[inner], self.base[word[inner]], n)


def suffix_codes(g: Grams, k: int) -> np.ndarray:
    """For each code of level k the code one level lower of the same n-gram without its first symbol."""
    out = np.zeros(len(g.names[k]), np.int64)
    ok = g.codes[k] >= 0
    out[g.codes[k][ok]] = g.codes[k - 1][ok]
    return out


def scored(docs: DataFrame, training, keep: list[str], order: int = ORDER, prior: float = PRIOR) -> DataFrame:
    """`keep` columns of docs, n_tokens, n_known, train_tokens, base_score, score; learned from the rows where `training`."""
    spark = prepare(docs.sparkSession)
    text = F.col("text").cast("string")
    rows = docs.select(*[F.col(c).alias(f"k{i}") for i, c in enumerate(keep)], text.alias("text"), training.alias("training"))
    size = size_of(rows)[1]
    n = max(1, -(-size // BLOCK_BYTES))
    least = int(spark.conf.get("spark.sql.shuffle.partitions"))
    tasks, parts = max(least, n // BLOCKS_A_TASK), max(least, size // BYTES_A_PART)
    block = block_of(n, tasks, "text", *[f"k{i}" for i in range(len(keep))])
    dealt = rows.withColumn("block", block).repartition(tasks, "block")
    m, part_keys = len(keep), keys(parts, parts)

    def send(frame: pa.Table) -> pa.Table:
        rest()
        block, grams = frame.column("block")[0].as_py(), Grams(frame.column("text").cast(pa.binary()).to_pylist(), order)
        words, others = _levels(grams.counts(frame.column("training").to_numpy()))
        (own, edges), (more, ends), names = *_dealt(grams, parts), _several(grams)
        blobs = []
        for i in range(parts):
            w, o = own[edges[i] : edges[i + 1]], more[ends[i] : ends[i + 1]]
            blobs.append(pack(differences(grams.names[0][w]), grams.check[w], words[w].astype(np.uint32), differences(names[o]), others[o].astype(np.uint32)))
        return pa.table({"part": pa.array(part_keys, pa.int32()), "block": np.full(parts, block, np.int32), "number": pa.array(range(parts), pa.int32()), "blob": pa.array(blobs, pa.binary())})

    sent = dealt.groupBy("block").applyInArrow(send, _PACKED).repartition(parts, "part")
    back = sent.mapInArrow(_totals, _PACKED)
    own = [dealt.schema[f"k{i}"] for i in range(m)]
    out = T.StructType(own + [T.StructField(x, t) for x, t in (("n_tokens", T.LongType()), ("n_known", T.LongType()), ("train_tokens", T.LongType()), ("base_score", T.DoubleType()), ("score", T.DoubleType()))])

    def score(frame: pa.Table, counts: pa.Table) -> pa.Table:
        if not frame.num_rows:
            return pa.Table.from_batches([], schema=_arrow(out))
        texts = frame.column("text").cast(pa.binary()).to_pylist()
        grams = Grams(texts, order)
        mine = grams.counts(frame.column("training").to_numpy())
        words, others = _levels(mine)
        (own, edges), (more, ends) = _dealt(grams, parts)
        total = distinct = 0
        for number, blob in zip(counts.column("number").to_pylist(), counts.column("blob").to_pylist(), strict=True):
            at, value, at_more, value_more, whole = unpack(blob)
            total, distinct = total + int(whole[0]), distinct + int(whole[1])
            words[own[edges[number] + np.cumsum(at.astype(np.int64))]] = value
            others[more[ends[number] + np.cumsum(at_more.astype(np.int64))]] = value_more
        known = [words, *np.split(others, np.cumsum([len(c) for c in mine[1:]])[:-1])] if order > 1 else [words]
        machine = Automaton(grams, known, total, distinct, prior)
        s, base = machine.read()
        at = np.flatnonzero(~grams.first)
        seen = np.bincount(grams.owner[at], known[0][grams.codes[0][at]] > 0, len(texts)).astype(np.int64)
        columns = [frame.column(f"k{i}") for i in range(m)] + [pa.array(grams.sizes), pa.array(seen), pa.array(np.full(len(texts), total, np.int64)), pa.array(base), pa.array(s)]
        return pa.table(columns, schema=_arrow(out))

    found = dealt.groupBy("block").cogroup(back.groupBy("block")).applyInArrow(score, out)
    return found.select(*[F.col(f"k{i}").alias(c) for i, c in enumerate(keep)], "n_tokens", "n_known", "train_tokens", "base_score", "score")


_PACKED = T.StructType([T.StructField("part", T.IntegerType()), T.StructField("block", T.IntegerType()), T.StructField("number", T.IntegerType()), T.StructField("blob", T.BinaryType())])


def _levels(counts: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """Counts of words, and of all longer n-grams one level after the other."""
    return counts[0].astype(np.int64), np.concatenate([np.zeros(0, np.int64), *counts[1:]]).astype(np.int64)


def _several(grams: Grams) -> np.ndarray:
    return np.concatenate([np.zeros(0, np.uint64), *grams.names[1:]])


def _dealt(grams: Grams, parts: int):
    """Order and edges by part of the words, and of the longer n-grams."""
    return dealt_out(grams.names[0], parts), dealt_out(_several(grams), parts)


def _summed(counts: np.ndarray, *keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """For each entry the sum of the counts of all that agree with it in all keys; one entry of each that agree, marked."""
    total, one = np.empty_like(counts), np.zeros(len(counts), bool)
    by = np.argsort(keys[-1])
    if len(keys) > 1 and len(by):  # where the last key does not tell entries apart, the others do
        tied = np.concatenate(([False], (keys[-1][by][1:] == keys[-1][by][:-1]) & (keys[0][by][1:] != keys[0][by][:-1])))
        by = np.lexsort(keys) if tied.any() else by
    if len(by):
        new = np.zeros(len(by), bool)
        new[0] = True
        for k in keys:
            new[1:] |= k[by][1:] != k[by][:-1]
        start = np.flatnonzero(new)
        total[by] = np.repeat(np.add.reduceat(counts[by], start), np.diff(np.append(start, len(by))))
        one[by[start]] = True
    return total, one


def _totals(batches):
    """For the parts of one task: places (as differences) and totals of a block's words and n-grams whose total is not the block's own count; then tokens and different words of training texts in the part."""
    parts: dict[int, list] = {}
    for b in batches:
        for key, block, number, blob in zip(*[c.to_pylist() for c in b.columns], strict=True):
            parts.setdefault(number, []).append((key, block, blob))
    for number in list(parts):
        rows = parts.pop(number)
        opened = [unpack(blob) for _, _, blob in rows]
        names, check, words, others, more = ([x[i] for x in opened] for i in range(5))
        words, more_ = (np.concatenate(x).astype(np.int64) for x in (words, more))
        check = np.concatenate(check)
        total, one = _summed(words, check, np.concatenate([np.cumsum(x) for x in names]))
        token = check != np.uint64(word_check(START))
        whole = np.array([words[token].sum(), np.count_nonzero(one & token & (total > 0))], np.uint64)
        total_more, _ = _summed(more_, np.concatenate([np.cumsum(x) for x in others]))
        first = second = 0
        for (key, block, _), a, b in zip(rows, names, others, strict=True):
            out = []
            for now, was, at, n in ((total, words, first, len(a)), (total_more, more_, second, len(b))):
                changed = np.flatnonzero(now[at : at + n] != was[at : at + n])
                out += [np.diff(changed, prepend=0).astype(np.uint32), now[at : at + n][changed].astype(np.uint64)]
            first, second = first + len(a), second + len(b)
            yield pa.RecordBatch.from_arrays([pa.array([key], pa.int32()), pa.array([block], pa.int32()), pa.array([number], pa.int32()), pa.array([pack(*out, whole)], pa.binary())], names=["part", "block", "number", "blob"])


def _arrow(schema: T.StructType) -> pa.Schema:
    from pyspark.sql.pandas.types import to_arrow_schema

    return to_arrow_schema(schema)


def op6_lm_scoring(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    fold = crc_mod("doc_id", 10)
    found = scored(docs, fold != 0, ["doc_id"])
    return found.select("doc_id", (fold == 0).alias("held_out"), "n_tokens", "n_known", "train_tokens", "base_score", "score")
