"""The text operators against brute force on small fixtures, and their edge cases."""

from __future__ import annotations

import hashlib
import random
import re
import zlib

import duckdb
import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F, types as T

from walkpush.llm import decontaminate, idstore, langid, lm, packing, piece_fst, quality, quality_rules, sharding, simhash, suffix_dedup, suffix_sort
from walkpush.llm.common import table

DOCS = T.StructType([T.StructField("doc_id", T.LongType()), T.StructField("text", T.StringType()), T.StructField("lang", T.StringType()), T.StructField("source", T.StringType()), T.StructField("n_chars", T.LongType()), T.StructField("score", T.StringType())])
RNG = random.Random(3)
WORDS = ["the", "Of", "and", "être", "groß", "año", "don't", "x1", "###", "alpha", "beta", "gamma", "delta", "世界", "ﬁ"]


def prose(n: int) -> str:
    return " ".join(RNG.choice(WORDS) for _ in range(n))


PASSAGE = " ".join(f"passage{i} word" for i in range(12))
ITEM = "one two three four five six seven eight nine ten eleven"
LONG = prose(20_000)
TEXTS = {
    1: prose(60) + " " + PASSAGE + " " + prose(20), 2: None, 3: "", 4: "   \n\t ", 5: "1234 !!", 6: prose(30) + " " + PASSAGE + " tail é" + prose(5), 7: LONG, 8: LONG + " more",
    9: "say ONE two, three four five six SEVEN eight nine ten (eleven) again", 10: "Line one here.\nLine one here.\n\nLine two there.\n" + prose(40), 11: "aaaa" * 300, 12: "aaaa" * 300, 13: "tiny", 14: " ".join(["a b c d e f g h"] * 6),
    15: "<|endoftext|> Σας   x <s> ▁ý", 16: "tiny", 17: prose(80),
}


NAMELESS = prose(25)


def rows():
    out = [(i, t, ["en", "fr", None][i % 3], f"src{i % 2}", len(t or ""), "clash") for i, t in TEXTS.items()]
    return [*out, (None, NAMELESS, "en", None, None, None), out[0]]  # a null id, a repeated row


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame(rows(), DOCS).repartition(3)


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], DOCS)


@pytest.fixture(scope="module")
def labels(spark):
    return spark.createDataFrame([(i, None if i == 17 else i % 2, 0) for i in range(1, 18)] + [(None, 1, 0)], "doc_id long, quality int, toxic int")


@pytest.fixture(scope="module")
def benchmark(spark):
    return spark.createDataFrame([(1, ITEM), (2, "tiny"), (3, None), (4, "..."), (None, "gamma delta qqq"), (1, ITEM)], "item_id long, text string")


def by_id(df, *columns):
    return {r["doc_id"]: tuple(r[c] for c in columns) for r in df.collect()}


def lower(t):
    return re.sub("[A-Z]", lambda m: m[0].lower(), t or "")


def words(t):
    return re.findall(r"[^\x20\x09-\x0D]+", t or "")


def test_sharding_matches_sql_and_moves_only_into_the_new_shard(docs, empty, tmp_path):
    found = sharding.numbered(docs, sharding.layout(8), sharding.layout(9))
    got = sorted(map(tuple, found.collect()), key=str)
    docs.write.parquet(str(tmp_path / "documents"))
    c = duckdb.connect()
    c.execute(f"create view documents as select * from '{tmp_path}/documents/*.parquet'")
    assert got == sorted(c.sql(f"select {', '.join(found.columns)} from ({sharding.oracle_sql()})").fetchall(), key=str)
    assert all(r[4] == r[6] or r[6] == 8 for r in got)
    for shard in {r[4] for r in got}:
        assert sorted(r[5] for r in got if r[4] == shard) == list(range(sum(r[4] == shard for r in got)))
    assert sharding.numbered(empty, sharding.layout(8), sharding.layout(9)).count() == 0


def test_tree_follows_weights_and_confines_movement(spark):
    ids = spark.range(4000).select(F.col("id").alias("doc_id"))
    a = sharding.Tree.of([[[(0, 1.0), (1, 1.0)]], [[(2, 1.0), (3, 3.0)]]])
    b = sharding.Tree.of([[[(0, 1.0), (1, 1.0)]], [[(2, 1.0), (3, 1.0)]]])
    x = ids.select(sharding.placed(F.col("doc_id"), a).alias("a"), sharding.placed(F.col("doc_id"), b).alias("b")).toPandas()
    share = x["a"].value_counts(normalize=True)
    assert abs(share[3] - 3 / 6) < 0.04 and abs(share[0] - 1 / 6) < 0.04
    moved = x[x["a"] != x["b"]]
    assert (moved["a"] >= 2).all()  # only out of the subtree that lost weight


def test_quality_scores_everything_and_learns(spark, docs, labels, empty):
    fold = F.col("doc_id") % 5 == 1
    got = quality.scores(docs, labels, fold, ["doc_id"]).collect()
    assert len(got) == len(rows()) and all(0 <= r["score"] <= 1 for r in got)
    assert quality.scores(empty, labels, fold, ["doc_id"]).count() == 0
    assert {r["score"] for r in quality.scores(docs, labels.where("quality > 5"), fold, ["doc_id"]).collect()} == {0.5}
    x, y = quality.isotonic(np.arange(6.0), np.array([0, 2, 1, 3, 3, 4.0]), np.full(6, 4.0))
    assert (np.diff(y) >= 0).all() and len(x) == len(y)


def test_quality_held_out(spark, small):
    from walkpush.llm.registry import QUERIES

    got = by_id(QUERIES["op2_quality"](spark, small), "held_out", "score")
    marks = {r["doc_id"]: r["quality"] for r in table(spark, small, "labels").collect()}
    a = [got[i][1] for i, q in marks.items() if q == 1 and got[i][0]]
    b = [got[i][1] for i, q in marks.items() if q == 0 and got[i][0]]
    assert np.mean([[x > y for y in b] for x in a]) > 0.9 if a and b else True


def reference_passages(texts):
    seen, out = {}, {}
    for i in sorted(texts):
        raw = (texts[i] or "").encode()
        gone = np.zeros(len(raw), bool)
        own = [raw[k : k + 50] for k in range(len(raw) - 49)]
        for k, w in enumerate(own):
            if seen.get(w, i) < i:
                gone[k : k + 50] = True
        for w in own:
            seen.setdefault(w, i)
        runs = int((np.diff(np.concatenate(([0], gone.astype(int)))) == 1).sum())
        out[i] = (len(raw), int(gone.sum()), runs, hashlib.sha256(bytes(np.frombuffer(raw, np.uint8)[~gone])).hexdigest())
    return out


_DIGEST = [("n_bytes", T.LongType()), ("n_removed", T.LongType()), ("n_spans", T.LongType()), ("kept_sha256", T.StringType())]


def test_passages_equal_brute_force(docs, empty, monkeypatch):
    monkeypatch.setattr(suffix_dedup, "BLOCK_BYTES", 20_000)
    got = by_id(suffix_dedup.repeats(docs, ["doc_id"], _DIGEST, suffix_dedup._digest), *[n for n, _ in _DIGEST])
    want = reference_passages({i if i is not None else 1 << 62: t for i, t in [(r[0], r[1]) for r in rows()]})
    assert {i: v for i, v in got.items() if i is not None} == {i: v for i, v in want.items() if i != 1 << 62}
    assert suffix_dedup.repeats(empty, ["doc_id"], _DIGEST, suffix_dedup._digest).count() == 0


def test_passages_random(spark, monkeypatch):
    rng = random.Random(5)
    parts = ["".join(rng.choice("abé \n") for _ in range(rng.randint(30, 90))) for _ in range(12)]
    texts = {i: "".join(rng.choice(parts)[rng.randint(0, 5) :] for _ in range(rng.randint(1, 5))) for i in range(60)}
    monkeypatch.setattr(suffix_dedup, "BLOCK_BYTES", 1500)
    frame = spark.createDataFrame(list(texts.items()), "doc_id long, text string")
    assert by_id(suffix_dedup.repeats(frame, ["doc_id"], _DIGEST, suffix_dedup._digest), *[n for n, _ in _DIGEST]) == reference_passages(texts)


def test_cut_texts_stay_valid(docs):
    got = suffix_dedup.without_repeats(docs)
    assert got.columns == docs.columns and got.count() == len(rows())
    first = by_id(got, "text", "n_chars")
    assert first[1][0] == TEXTS[1] and PASSAGE not in first[6][0] and first[6][1] == len(first[6][0]) and first[2] == (None, None)


@pytest.mark.parametrize("letters, width", [(2, 16), (3, 24), (200, 16)])
def test_deep_shallow_order(letters, width):
    rng = np.random.default_rng(letters)
    m = rng.integers(0, letters, (6000, width)).astype(np.uint8)
    m[3000:] = m[:3000]
    order = suffix_sort.sort(m, 1)
    strings = [bytes(x) for x in m[order]]
    assert strings == sorted(strings)
    shared = suffix_sort.common_prefixes(m, order, np.full(len(m), width))
    assert shared[1] == len([0 for a, b in zip(strings[0], strings[1], strict=True) if a == b]) or strings[0] != strings[1]


def test_language(spark, docs, empty):
    rng = random.Random(1)
    make = lambda syllables: " ".join("".join(rng.choice(syllables) for _ in range(rng.randint(1, 3))) for _ in range(40))
    en, fr = ["th", "ing", "er", "on"], ["eau", "oi", "é", "que"]
    train = spark.createDataFrame([(i, make(en if i % 2 else fr), "en" if i % 2 else "fr") for i in range(40)] + [(99, "x", None), (98, None, "en")], "doc_id long, text string, lang string")
    tests = spark.createDataFrame([(100 + i, make(en if i % 2 else fr)) for i in range(20)] + [(200, None), (201, ""), (202, "12 !"), (203, "q" * 5000)], "doc_id long, text string")
    got = by_id(langid.languages(tests, train, ["doc_id"]), "lang_pred", "score")
    assert all(got[100 + i][0] == ("en" if i % 2 else "fr") for i in range(20))
    assert got[200] == got[201] == got[202] == ("und", 0.0) and got[203][0] in ("en", "fr") and 0 <= got[203][1] <= 1
    assert langid.languages(empty, train, ["doc_id"]).count() == 0
    assert {r["lang_pred"] for r in langid.languages(tests, empty, ["doc_id"]).collect()} == {"und"}
    kept = langid.identified_only(docs)
    assert kept.columns == docs.columns


def test_forward_sums_all_segmentations():
    pieces = ["<unk>", "<0x61>", "a", "b", "ab", "ba", "aba", "<0xC3>", "<0xA9>"]
    p = np.random.default_rng(0).dirichlet(np.ones(len(pieces)))[:, None]
    lattice = langid.Lattice(pieces)

    def brute(w):
        if not w:
            return 1.0
        return sum(p[pieces.index(w[:k]), 0] * brute(w[k:]) for k in range(1, len(w) + 1) if w[:k] in ("a", "b", "ab", "ba", "aba"))

    for w in ("a", "ab", "ababa", "bbaab" * 3):
        assert langid.forward(lattice, [w], p)[0, 0] == pytest.approx(np.log(brute(w)))
    assert langid.forward(lattice, ["é"], p)[0, 0] == pytest.approx(np.log(p[7, 0] * p[8, 0]))


def test_long_words_are_fitted_by_logarithms():
    pieces = ["<unk>", "<0x61>", "a", "b", "ab", "bab", "<0xC3>", "<0xA9>"]
    lattice, p = langid.Lattice(pieces), np.full(8, 1 / 8)
    words, counts = ["abab" * 20, "bab" * 3, "é" + "ab" * 40, "a"], np.array([2.0, 1.0, 3.0, 5.0])
    plain, logs = np.zeros(8), np.zeros(8)
    langid._expected(words, counts, lattice, p, plain, False)
    langid._expected(words, counts, lattice, p, logs, True)
    assert np.allclose(plain, logs) and np.allclose(langid.expected(lattice, words, counts, p), plain)
    assert np.isfinite(langid.expected(lattice, ["ab" * 20_000], np.array([1.0]), p)).all()


def test_one_round_of_the_fit_equals_brute_force():
    pieces = ["<unk>", "a", "b", "ab", "ba", "aba"]
    p = np.random.default_rng(3).dirichlet(np.ones(len(pieces)))

    def ways(w):
        return [[]] if not w else [[q, *rest] for q in range(1, 6) if w.startswith(pieces[q]) for rest in ways(w[len(pieces[q]) :])]

    words, counts, want = ["abab", "bab", "aaba"], np.array([3.0, 1.0, 2.0]), np.zeros(6)
    for w, c in zip(words, counts, strict=True):
        chance = [np.prod(p[x]) for x in ways(w)]
        for x, q in zip(ways(w), chance, strict=True):
            np.add.at(want, x, c * q / sum(chance))
    assert np.allclose(langid.expected(langid.Lattice(pieces), words, counts, p), want)


def test_letters_are_those_of_unicode(spark):
    machine = langid.Identifier(langid.pieces_of(), ["en"], np.full((32000, 1), 1 / 32000))
    assert machine([t.encode() for t in ("½ ² Ⅷ 12 _", "é", "世", "a1")])[0] == ["und", "en", "en", "en"]


def test_line_features_of_letters():
    x = quality_rules.line_features([b"HELLOWORLD", b"Hello world", "ÉÉ a".encode()])
    assert x[0, 4] == 1 and x[0, 5] == 1 and x[1, 4] == pytest.approx(0.1) and x[2, 4] == 0


def test_the_gradient_of_the_field_is_that_of_its_likelihood():
    from itertools import product

    rng = np.random.default_rng(4)
    x, w, m = rng.normal(size=(4, quality_rules._F)), rng.normal(size=(quality_rules._F, 2)), rng.normal(size=(2, 2))
    score = lambda y: sum(x[i] @ w[:, c] for i, c in enumerate(y)) + sum(m[a, b] for a, b in zip(y, y[1:]))  # noqa: B905, E731
    chance = {y: np.exp(score(y)) for y in product((0, 1), repeat=4)}
    z, emit, move = sum(chance.values()), np.zeros_like(w), np.zeros_like(m)
    for y, p in chance.items():
        for i, c in enumerate(y):
            emit[:, c] += p / z * x[i]
        for a, b in zip(y, y[1:]):  # noqa: B905
            move[a, b] += p / z
    padded = np.zeros((1, 6, quality_rules._F))
    padded[0, :4] = x
    got = quality_rules._expected(padded, np.array([4]), np.ones(1), w, m)
    assert np.allclose(got[0], emit) and np.allclose(got[1], move)


def test_the_field_learns_lines_from_documents():
    prose = [b"The river ran past the old mill and on to the sea that day.", b"People of the town came down to look at the water.", b"It had never been so high before, they said to each other."]
    furniture = [b"HOME | ABOUT | MENU", b"click here | subscribe"]
    rng = random.Random(8)
    texts, quality = [], []
    for i in range(60):
        own = [rng.choice(prose) + b" %d" % rng.randrange(10**6) for _ in range(5)]
        texts.append([furniture[0], *own, furniture[1]] if i % 2 else [b"$$$ ### %d !!!" % rng.randrange(10**6) for _ in range(4)] + [own[0]])
        quality.append(i % 2)
    names = [[hash(x) for x in own] for own in texts]
    sequences = [quality_rules.line_features(own) for own in texts]
    field = quality_rules.trained(sequences, names, [np.array([len(x) for x in own], float) for own in texts], quality)
    good, poor = field.viterbi(sequences[1]), field.viterbi(sequences[0])
    assert good.tolist() == [0, 1, 1, 1, 1, 1, 0] and poor[:4].sum() == 0
    assert 0.5 < quality_rules.content_share(b"\n".join(texts[1]), field) < 1


def test_the_field_is_fitted_on_all_lines(spark):
    head, tail = "\n".join(f"line {i} of prose here" for i in range(150)), "\n".join(["### $$$ |||"] * 60)
    docs = spark.createDataFrame([(i, head + "\n" + tail if i % 2 else head) for i in range(8)], "doc_id long, text string")
    seen = []
    fit, quality_rules.fit_field = quality_rules.fit_field, lambda x, y: seen.append(sorted(map(len, x))) or fit(x, y)
    try:
        quality_rules.learn(docs, spark.createDataFrame([(i, i % 2) for i in range(8)], "doc_id long, quality int"))
    finally:
        quality_rules.fit_field = fit
    assert seen and all(x == [150] * 4 + [210] * 4 for x in seen)


def test_rules_equal_brute_force(docs, labels, empty):
    got = by_id(quality_rules.judged(docs, labels, ["doc_id"]), "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept")
    for i, t in TEXTS.items():
        w = words(t)
        lines = [x for x in (t or "").split("\n") if words(x)]
        found = {}
        for k in range(len(w) - 7):
            found.setdefault(tuple(w[k : k + 8]), []).append(k)
        covered = {j for at in found.values() if len(at) > 1 for k in at for j in range(k, k + 8)}
        base = (len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", t or "")), len(lines) - len(set(lines)), len(covered))
        failed = len(w) < 20 or 100 * len(covered) > 30 * len(w)
        assert got[i][:6] == (*base, failed), i
        assert not (failed and got[i][6])
    assert quality_rules.judged(empty, labels, ["doc_id"]).count() == 0


def _cheapest(machine, segment):
    """The cheapest of all paths of the composition, by trying each."""
    lattice, paths = machine.compose(segment), [(0.0, 0, [])]
    done = []
    while paths:
        cost, at, own = paths.pop()
        if at == len(segment):
            done.append((cost, own))
            continue
        for end, piece, weight in lattice[at]:
            between = 0.0 if not own or piece < 0 or own[-1] < 0 else machine.weight(own[-1], piece)
            alone = 0.0 if piece < 0 or machine.whole(piece) else float("inf")
            if cost + weight + between + alone < float("inf"):
                paths.append((cost + weight + between + alone, end, [*own, piece]))
    return done


def test_shortest_path_of_the_composition():
    machine = piece_fst.Transducer(piece_fst.vocabulary_of())
    for segment in ("▁the", "▁hello", "▁internat", "▁①x", "abcab"):
        found = _cheapest(machine, segment)
        assert len(found) == 1  # what is not forbidden is one path
        flat = [b for p, c in zip(found[0][1], segment if -1 in found[0][1] else found[0][1], strict=False) for b in ([p] if p >= 0 else [machine.fallback[x] for x in c.encode()])]
        assert machine.path(segment) == flat or -1 in found[0][1]
    free = piece_fst.Transducer([("▁", -1.0, "piece"), ("a", -5.0, "piece"), ("b", -5.0, "piece"), ("ab", -2.0, "piece")])
    assert free.path("▁ab") == [0, 3]


def test_viterbi_is_the_best_labelling():
    from itertools import product

    rng = np.random.default_rng(2)
    field = quality_rules.Field(rng.normal(size=(quality_rules._F, 2)), rng.normal(size=(2, 2)))
    x = rng.normal(size=(6, quality_rules._F))
    score = lambda y: sum(x[i] @ field.weights[:, c] for i, c in enumerate(y)) + sum(field.moves[a, b] for a, b in zip(y, y[1:]))  # noqa: B905, E731
    assert tuple(field.viterbi(x)) == max(product((0, 1), repeat=6), key=score)


def test_language_model_equals_brute_force(docs, empty, monkeypatch):
    from collections import Counter
    from math import log10

    monkeypatch.setattr(lm, "BLOCK_BYTES", 20_000)
    monkeypatch.setattr(lm, "STRETCH", 37)
    held = lambda i: zlib.crc32(("" if i is None else str(i)).encode()) % 10 == 0
    got = {}
    for r in lm.scored(docs, F.crc32(F.coalesce(F.col("doc_id").cast("string"), F.lit("")).cast("binary")) % 10 != 0, ["doc_id"]).collect():
        got[r["doc_id"]] = r
    tokens = [(r[0], [*words(lower(r[1])), None]) for r in rows()]
    one, two, three, starts = Counter(), Counter(), Counter(), 0
    for i, w in tokens:
        if not held(i):
            one.update(w)
            two.update(zip([0, *w], w, strict=False))
            three.update(zip([0, *w], w, w[1:], strict=False))
            starts += 1
    n, v, k = sum(one.values()), len(one), lm.PRIOR

    def probability(h, a):
        """Of a after the history h, of at most two symbols."""
        if not h:
            return (one[a] + 0.1) / (n + 0.1 * (v + 1))
        seen = {1: lambda: starts if h[0] == 0 else one[h[0]], 2: lambda: two[h]}[len(h)]()
        return ({1: two, 2: three}[len(h)][(*h, a)] + k * probability(h[1:], a)) / (seen + k)

    for i, w in tokens:
        p = lambda a: probability((), a)
        r = got[i]
        assert (r["n_tokens"], r["n_known"], r["train_tokens"]) == (len(w), sum(one[a] > 0 for a in w), n)
        assert r["base_score"] == pytest.approx(sum(log10(p(a)) for a in w), abs=1e-6)
        read = [0, *w]
        assert r["score"] == pytest.approx(sum(log10(probability(tuple(read[max(0, j - 1) : j + 1]), a)) for j, a in enumerate(w)), abs=1e-6), i
    assert lm.scored(empty, F.lit(True), ["doc_id"]).count() == 0


@pytest.mark.parametrize("order", [1, 2, 3, 4])
def test_the_automaton_is_proper_and_carries_its_state(order):
    texts = [b"a b a b c", b"a b c", b"c a", b"x a b", b""]
    grams = lm.Grams(texts, order)
    counts = grams.counts(np.array([True, True, True, False, True]))
    total, distinct = int(counts[0][1:].sum()), int((counts[0][1:] > 0).sum())
    machine = lm.Automaton(grams, counts, total, distinct)
    unseen = int((counts[0][1:] == 0).sum())
    for state in range(len(machine.fail)):  # words seen, those not, and the rest of what nobody has seen add up to one
        out = 10 ** machine.step(np.full(machine.words - 1, state), np.arange(1, machine.words))[1]
        left = 1 - out.sum()
        assert abs(left - (1 - unseen) * 10 ** machine.step(np.array([state]), np.array([_unseen(counts)]))[1][0]) < 1e-9
    whole = machine.read()
    for stretch in (1, 2, 3):
        lm.STRETCH, was = stretch, lm.STRETCH
        try:
            assert np.allclose(machine.read()[0], whole[0])
        finally:
            lm.STRETCH = was


def _unseen(counts):
    return int(np.flatnonzero(counts[0] == 0)[-1])


def test_packed_rows_and_keys():
    a = np.sort(np.random.default_rng(1).integers(0, 1 << 63, 5000).astype(np.uint64))
    order, edges = packing.dealt(a, 7)
    back = np.concatenate([np.cumsum(packing.unpack(packing.pack(packing.differences(a[order[x:y]])))[0]) for x, y in zip(edges[:-1], edges[1:], strict=True)])
    assert (back == (a[order] & np.uint64((1 << packing.BITS) - 1))).all()
    assert [x.tolist() for x in packing.unpack(packing.pack(np.zeros(0, np.uint32), np.arange(3)))] == [[], [0, 1, 2]]
    assert len(set(packing.keys(50, 8))) == 50


def test_id_store_round_trip(spark, docs, empty):
    from walkpush import _tokenizer_assets
    from tokenizers import Tokenizer

    library = Tokenizer.from_file(_tokenizer_assets.path("word_bpe_49k.json"))
    folder = idstore.write_store(docs)
    assert idstore.verify(spark, folder) and len(idstore.root(spark, folder)) == 64
    ids = {r["leaf"]: np.frombuffer(r["ids"], "<u4").tolist() for r in idstore.read_documents(spark, folder, ids=True).collect()}
    sums = {r["start"]: (r["doc_id"], r["n_tokens"], r["ids_crc32"]) for r in idstore.checksums(spark, folder).collect()}
    assert spark.read.parquet(f"{folder}/chunks").groupBy("digest").count().where("count > 1").isEmpty()
    found, start = sorted(idstore.read_recipes(spark, folder).collect(), key=lambda r: r["start"]), 0
    assert [r["doc_id"] for r in found] == sorted((r[0] for r in rows()), key=lambda i: (i is not None, i or 0))
    texts = {r[0]: r[1] for r in rows()}
    for r in found:
        want = [*library.encode(texts[r["doc_id"]] or "", add_special_tokens=False).ids, 1]
        assert ids[r["leaf"]] == want and r["start"] == start
        assert sums[start] == (r["doc_id"], len(want), zlib.crc32(np.array(want, "<u4").tobytes()))
        start += len(want)
    nothing = idstore.write_store(empty)
    assert idstore.read_recipes(spark, nothing).count() == 0 and idstore.checksums(spark, nothing).count() == 0


def test_store_notices_damage(spark, docs):
    folder = idstore.write_store(docs)
    chunks = spark.read.parquet(f"{folder}/chunks").withColumn("ids", F.lit(b"\x00\x00"))
    chunks.write.parquet(f"{folder}/bad")
    spark.read.parquet(f"{folder}/bad").write.mode("overwrite").parquet(f"{folder}/chunks")
    with pytest.raises(Exception, match="damaged"):
        idstore.checksums(spark, folder).count()


def test_store_notices_altered_recipes(spark, docs):
    for forged, says in ((False, "recipe .* does not verify"), (True, "manifest does not verify")):
        folder = idstore.write_store(docs)
        found = spark.read.parquet(f"{folder}/recipes")
        rows = [r.asDict() for r in found.collect()]
        assert max(len(r["digests"]) for r in rows) > 2
        for r in rows:
            r["digests"] = [bytes(x) for x in r["digests"][::-1]]  # the same chunks in another order
            if forged:
                r["leaf"] = idstore.leaf(r["n_tokens"], r["digests"])
        spark.createDataFrame(rows, found.schema).write.mode("overwrite").parquet(f"{folder}/recipes")
        with pytest.raises(Exception, match=says):
            idstore.checksums(spark, folder).count()


def test_pieces_equal_the_library_and_decode(docs, empty):
    from walkpush import _tokenizer_assets
    import sentencepiece

    sp = sentencepiece.SentencePieceProcessor(model_file=_tokenizer_assets.path("piece_bpe_32k.model"))
    got = by_id(piece_fst.encoded(docs, ["doc_id"]), "ids", "n_tokens", "round_trip")
    for i, t in TEXTS.items():
        assert got[i][0] == sp.encode(t or "") and got[i][2], i
    machine = piece_fst.Transducer(piece_fst.vocabulary_of())
    rng = random.Random(2)
    for _ in range(300):
        s = "".join(rng.choice("abcdeé ,.\n\tЖ世①'<0") for _ in range(rng.randint(0, 40)))
        assert machine.encode(s).tolist() == sp.encode(s) and machine.decode(machine.encode(s)) == s
    for text in ("", " ", "a", " a", "a b\n c", "\n", "\n\na ", "a  b", "x\n\n", "a \n b", "▁a b", "é\tb c"):
        assert machine.segments(text) == machine.cut.findall(machine.normalise(text)), repr(text)
        assert machine.encode(text).tolist() == sp.encode(text)
    lattice = machine.compose("▁the①")
    assert (4, machine.ids["▁the"], machine.own[machine.ids["▁the"]]) in lattice[0] and lattice[4] == [(5, piece_fst._BYTES, 3 * machine.byte_weight)]
    back = by_id(piece_fst.decoded(piece_fst.encoded(docs, ["doc_id"]), ["doc_id"]), "text")
    assert back[17][0] == TEXTS[17] and piece_fst.encoded(empty, ["doc_id"]).count() == 0


def reference_fingerprint(t):
    w = words(lower(t))
    if not w:
        return 0
    h = [xxhash.xxh64_intdigest(" ".join(w[k : k + 4]).encode(), 42) for k in range(max(1, len(w) - 3))]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def test_fingerprints(docs, empty):
    got = by_id(simhash.near_duplicates(docs, ["doc_id"]), "fp", "component_id")
    for i, t in TEXTS.items():
        assert got[i][0] % (1 << 64) == reference_fingerprint(t), i
    assert got[2][1] == got[3][1] == got[4][1] == 2 and got[16][1] == 13
    assert simhash.near_duplicates(empty, ["doc_id"]).count() == 0
    one = simhash.one_of_each(docs)
    kept = [r["doc_id"] for r in one.collect()]
    assert one.columns == docs.columns and len(kept) == len(set(kept)) and {1, 2, 13, 17} <= set(kept) and not {3, 4, 16, 12} & set(kept)


def test_anchors_link_all_within_four_bits_and_no_others(spark):
    rng = random.Random(4)
    base = [rng.getrandbits(64) for _ in range(40)]
    fps = {0}
    for b in base:
        fps.add(b)
        for k in (1, 2, 3, 4, 5, 6):
            fps.add(b ^ sum(1 << x for x in rng.sample(range(64), k)))
    fps = sorted(fps)
    frame = spark.createDataFrame([(simhash._signed(x),) for x in fps], "fp long")
    found = {tuple(sorted((r["a"] % (1 << 64), r["b"] % (1 << 64)))) for r in simhash.links(frame, len(fps)).collect()}
    close = {(x, y) for i, x in enumerate(fps) for y in fps[i + 1 :] if (x ^ y).bit_count() <= 4}
    assert found <= close
    assert _components(fps, found) == _components(fps, close)


def _components(nodes, edges):
    root = {n: n for n in nodes}

    def top(x):
        while root[x] != x:
            x = root[x]
        return x

    for a, b in edges:
        x, y = top(a), top(b)
        root[max(x, y)] = min(x, y)
    return {n: top(n) for n in nodes}


def test_wide_anchors_grow_the_same_sets():
    rng = random.Random(6)
    fp = np.array([1 << rng.randrange(64) for _ in range(100)] + [rng.getrandbits(64) for _ in range(50)], np.uint64)
    pairs = [(int(a), int(b)) for x, y in simhash._grown(fp) for a, b in zip(x, y, strict=True)]
    nodes = sorted(set(fp.tolist()))
    close = [(x, y) for i, x in enumerate(nodes) for y in nodes[i + 1 :] if (x ^ y).bit_count() <= 4]
    assert _components(nodes, pairs) == _components(nodes, close)


def reference_hits(texts, items):
    split = lambda t: re.findall("[^\x00-\x2f\x3a-\x60\x7b-\x7f]+", lower(t))
    windows = {}
    for i, t in items:
        w = split(t)
        for k in range(max(1, len(w) - 9) if w else 0):
            windows.setdefault(tuple(w[k : k + 10]), set()).add("null" if i is None else str(i))
    out = {}
    for i, t in texts.items():
        w, hit, names = split(t), set(), set()
        for n in {len(x) for x in windows}:
            for k in range(len(w) - n + 1):
                if own := windows.get(tuple(w[k : k + n])):
                    hit.update(range(k, k + n))
                    names |= own
        out[i] = (len(w), len(hit), len(names), hashlib.sha256(",".join(sorted(names)).encode()).hexdigest(), bool(hit))
    return out


@pytest.mark.parametrize("most", [decontaminate.MOST_ITEM_BYTES, 30])
def test_contamination_equals_brute_force(docs, benchmark, empty, most):
    columns = ("n_words", "n_hit", "n_items", "items_sha256", "contaminated")
    got = by_id(decontaminate.contamination(docs, benchmark, ["doc_id"], most=most), *columns)
    want = reference_hits(TEXTS, [(r["item_id"], r["text"]) for r in benchmark.collect()])
    assert {i: got[i] for i in TEXTS} == want
    assert decontaminate.contamination(empty, benchmark, ["doc_id"], most=most).count() == 0
    assert not any(r["contaminated"] for r in decontaminate.contamination(docs, benchmark.where("item_id > 99"), ["doc_id"], most=most).collect())


def test_spans_map_to_the_original(docs, benchmark):
    spans = by_id(decontaminate.contamination(docs, benchmark, ["doc_id"]), "spans")[9][0]
    assert [TEXTS[9][s["start"] : s["end"]] for s in spans] == ["ONE two, three four five six SEVEN eight nine ten (eleven"]
    kept = {r["doc_id"] for r in decontaminate.clean_only(docs, benchmark).collect()}
    assert 9 not in kept and 13 not in kept and {2, 3, 17} <= kept
