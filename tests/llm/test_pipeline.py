"""The pipeline against plain code, on small documents with every kind of row, and on the small tables."""

from __future__ import annotations

import random

import numpy as np
import pytest

import corpus_pipeline as pipeline
from test_operators import DOCS, ITEM, PASSAGE, _components, reference_fingerprint, reference_hits
from walkpush.llm import langid
from walkpush.llm.common import crc_mod, settled, table

RNG = random.Random(11)
EN, FR = ["the", "of", "thing", "other", "with"], ["eau", "oiseau", "été", "quelque", "du"]


def prose(words, n):
    return " ".join(RNG.choice(words) + RNG.choice("aeiou") for _ in range(n))


def fixture():
    out = [(i, prose(EN if i % 2 else FR, 60), "en" if i % 2 else "fr") for i in range(1, 25)]
    shared = PASSAGE + " " + prose(EN, 20)
    out += [(30, prose(EN, 30) + " " + shared, "en"), (31, shared + " " + prose(EN, 30) + " é", "en"), (32, prose(FR, 20) + " " + ITEM + " " + prose(FR, 20), "fr")]
    out += [(40, out[0][1], "en"), (41, out[1][1] + " x", "fr"), (50, None, "en"), (51, "", None), (52, "12 !", None), (53, prose(EN, 4000), "en")]
    rows = [(i, t, lang, "src", None if t is None else len(t), "clash") for i, t, lang in out]
    return [*rows, rows[2], (None, prose(EN, 40), "en", None, None, None)]


def last(i):
    return i if i is not None else (1 << 63) - 1


def plain(spark, docs, items):
    """{doc_id: ids} that run() should give, stage by stage."""
    from walkpush import _tokenizer_assets
    import sentencepiece

    training = docs.where(crc_mod("doc_id", 4) != 2)
    judged = langid.languages(docs, training, ["doc_id", "text"]).collect()
    rows = [(r["doc_id"], r["text"]) for r in judged if r["lang_pred"] != "und" and r["score"] >= langid.LEAST_SCORE]
    fps = {t: reference_fingerprint(t) for _, t in rows}
    nodes = sorted(set(fps.values()))
    of = _components(nodes, [(x, y) for i, x in enumerate(nodes) for y in nodes[i + 1 :] if (x ^ y).bit_count() <= 4])
    first = {}
    for i, t in rows:
        key = of[fps[t]]
        first[key] = min(first.get(key, (last(i), t)), (last(i), t), key=lambda x: x[0])
    texts = {i: t for i, t in first.values()}
    seen, cut = {}, {}
    for i in sorted(texts):
        raw = texts[i].encode()
        gone = np.zeros(len(raw), bool)
        windows = [raw[k : k + 50] for k in range(len(raw) - 49)]
        for k, w in enumerate(windows):
            if w in seen:
                gone[k : k + 50] = True
        seen |= dict.fromkeys(windows)
        out, at = [], 0
        for c in texts[i]:
            size = len(c.encode())
            if not gone[at : at + size].all():
                out.append(c)
            at += size
        cut[i] = "".join(out)
    clean = {i: t for i, t in cut.items() if not reference_hits({i: t}, items)[i][4]}
    sp = sentencepiece.SentencePieceProcessor(model_file=_tokenizer_assets.path("piece_bpe_32k.model"))
    return {i: sp.encode(t) for i, t in clean.items()}


def test_run_equals_plain_code(spark, tmp_path):
    docs = spark.createDataFrame(fixture(), DOCS).repartition(3)
    docs.write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([(1, ITEM), (None, "nothing of the kind")], "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    got = {last(r["doc_id"]): r["ids"] for r in pipeline.run(spark, str(tmp_path)).collect()}
    want = plain(spark, docs, [(1, ITEM), (None, "nothing of the kind")])
    assert got == want and 30 in got and 31 in got and not {32, 40, 50, 51, 52} & set(got)


def test_empty_tables(spark, tmp_path):
    spark.createDataFrame([], DOCS).write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([], "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    assert pipeline.run(spark, str(tmp_path)).count() == 0


@pytest.mark.parametrize("name", ["small"])
def test_stages_on_the_tables(spark, small, name):
    docs = table(spark, small, "documents")
    assert [n for n, _ in pipeline.STAGES] == ["language", "near_duplicates", "repeats", "decontaminate", "pieces"]
    for stage, f in pipeline.STAGES:
        out = settled(f(spark, docs, small))
        if stage != "pieces":
            assert out.columns == docs.columns
        assert {r["doc_id"] for r in out.select("doc_id").collect()} <= {r["doc_id"] for r in docs.select("doc_id").collect()}
        docs = out
    assert docs.where("not round_trip").isEmpty() and docs.count() > 0
