"""What the second round of findings turned up."""

import heapq
import itertools

from walkpush import partition
from walkpush.graph import Graph


def _one_by_one(rows, parts):
    heap = [(0, p) for p in range(parts)]
    out = {}
    for v, chunk, load in sorted(rows, key=lambda r: (-r[2], r[0], r[1])):
        total, p = heapq.heappop(heap)
        out[v, chunk] = p
        heapq.heappush(heap, (total + load, p))
    return out


def test_every_item_goes_where_longest_first_puts_it(spark):
    """Beyond the list on the driver too: not only the loads, the part of each item."""
    loads = [900, 340, 77] + [60] * 3 + [9] * 40 + [7] * 31 + [2] * 150 + [1] * 90
    rows = [(37 * i % 997, 0, load) for i, load in enumerate(loads)]
    frame = spark.createDataFrame(rows, "v long, chunk int, load int")
    want = _one_by_one(rows, 5)
    for heavy in (2, 6, 50, 1000):
        got = {(r["v"], r["chunk"]): r["part"] for r in partition.longest_first(frame, 5, heavy).collect()}
        assert got == want
    assert Graph.of(spark.createDataFrame([(i, i % 7) for i in range(60)], "src long, dst long"), parts=3, least=1).m == 60


def test_complete_streams_pass_the_driver_by(spark, small):
    """No sink in memory: its table would be among the views."""
    from walkpush import streaming

    before = {t.name for t in spark.catalog.listTables()}
    x = streaming.events(spark, small).groupBy("event_type").count()
    for mode in ("complete", "update"):
        got = {r["event_type"]: r["count"] for r in streaming.drained(x, mode).collect()}
        assert sum(got.values()) == spark.read.parquet(f"{small}/events.parquet").count()
    assert {t.name for t in spark.catalog.listTables()} == before


def test_scalar_functions_and_the_small_graph_read_a_table(spark, small):
    from walkpush import catalog

    for name in ("fn_md5_uniform", "source_range_graph", "udf_scalar_uniform", "fn_math_log_bounds"):
        assert catalog.queries()[name](spark, small).inputFiles()


def test_parts_of_the_language_model_count_tokens_and_words():
    """N and V come with the counts that travel anyway, not from a pass and an exchange of their own."""
    import numpy as np
    import pyarrow as pa

    from walkpush.llm import lm
    from walkpush.llm.packing import differences, pack, unpack

    blocks, parts, rows = [[b"a b a", b"C c"], [b"b d", None, b"held out words"]], 3, []
    for block, texts in enumerate(blocks):
        grams = lm.Grams(texts)
        words, others = lm._levels(grams.counts(np.array([t is None or b"held" not in t for t in texts])))
        (own, edges), (more, ends), names = *lm._dealt(grams, parts), lm._several(grams)
        for i in range(parts):
            w, o = own[edges[i] : edges[i + 1]], more[ends[i] : ends[i + 1]]
            rows.append((i, block, i, pack(differences(grams.names[0][w]), grams.check[w], words[w].astype(np.uint32), differences(names[o]), others[o].astype(np.uint32))))
    batch = pa.RecordBatch.from_arrays([pa.array(c) for c in zip(*rows, strict=True)], names=["part", "block", "number", "blob"])
    got = {0: [0, 0], 1: [0, 0]}
    for out in lm._totals(iter([batch])):
        whole = unpack(out.column(3)[0].as_py())[4].tolist()
        got[out.column(1)[0].as_py()] = [a + b for a, b in zip(got[out.column(1)[0].as_py()], whole, strict=True)]
    assert got == {0: [11, 5], 1: [11, 5]}  # a b c d and the end


def test_rounds_of_a_batch_need_no_walks(spark, small, monkeypatch):
    from walkpush import methods, single_source

    def none(*a, **k):
        raise AssertionError("walks were made")

    monkeypatch.setattr(single_source, "index_of", none)
    assert methods.ppr_batch_rounds(spark, small).count() == 10


def test_blocks_move_what_rows_move(spark, small, monkeypatch):
    """F2 and others: sweeps over blocks give the rows' residues and reserves, with hubs in chunks, sinks and several sources."""
    from walkpush.graph import Graph
    from walkpush.push import sweeps

    from walkpush import blocks as bl

    for edges, (name, dangling, options) in itertools.product((1, 1 << 20), (("docsrc", "absorb", {"parts": 8, "least": 1}), ("activity", "absorb", {"parts": 20, "least": 1}), ("cust2supp", "restart", {}), ("cust2supp", "absorb", {"parts": 3}))):
        g = Graph.load(spark, small, name, dangling, **options)
        g.indexes.pop("blocks", None)
        monkeypatch.setattr(bl, "EDGES_A_BLOCK", edges)  # several blocks, then one
        if "least" in options:
            assert g.heavy is not None
        ids = [r["v"] for r in g.vertices.where("out_deg > 0").orderBy("v").limit(2).collect()]
        ids += [r["v"] for r in g.vertices.orderBy(g.vertices.out_deg.desc(), "v").limit(1).collect()]
        assert (bl.blocks(g).count > 1) == (edges == 1)
        rows, blocks = sweeps(g, ids, 0.2, 5, keep=True).state, sweeps(g, ids, 0.2, 5)
        want = {(x["s"], x["v"]): (x["r"], x["p"], x["salt"], x["deg"]) for x in rows.where("r > 0 or p > 0").collect()}
        got = {(x["s"], x["v"]): (x["r"], x["p"], x["salt"], x["deg"]) for x in blocks.state.collect()}
        assert got.keys() == want.keys()
        assert max(abs(a - b) for k in want for a, b in zip(want[k], got[k], strict=True)) < 1e-15
        top = {s: max(r for (x, _), (r, *_) in want.items() if x == s) for s in set(ids)}
        assert all(abs(blocks.rounds[-1].stats[s][0] - top[s]) < 1e-15 for s in top)


def test_walks_inside_a_block_are_the_walks_of_rounds(spark, small, monkeypatch):
    """F5, F17 and others: the same walks, rounds and numbers of a round without an exchange, with hubs and sinks."""
    from walkpush import blocks as bl, walks

    for name, dangling, options in (("activity", "absorb", {"parts": 20, "least": 1}), ("cust2supp", "restart", {}), ("cust2supp", "absorb", {})):
        g = Graph.load(spark, small, name, dangling, **options)
        for schedule in ("rounds", "pipelined"):
            waves = [walks.seeds(g.vertices, i, 2) for i in (0, 2)]
            g.indexes.pop("blocks", None)
            monkeypatch.setattr(bl, "EDGES_A_BLOCK", 1 << 20)
            inside = walks.walk(g, waves, 0.2, 42, schedule)
            got = sorted(map(tuple, inside.finished.collect()))
            monkeypatch.setattr(bl, "EDGES_A_BLOCK", 0)
            rounds = walks.walk(g, waves, 0.2, 42, schedule)
            assert got == sorted(map(tuple, rounds.finished.collect()))
            assert (inside.rounds, inside.log) == (rounds.rounds, rounds.log)


def test_one_run_gives_the_traces_of_all_rules(spark, small, monkeypatch):
    """the traces of top-k under each rule, from sweeps made once."""
    from walkpush import blocks as bl, topk, workloads

    g = Graph.load(spark, small, "basket")
    stop = g.guarantee().stop
    for edges in (1, 1 << 20):
        g.indexes.pop("blocks", None)
        monkeypatch.setattr(bl, "EDGES_A_BLOCK", edges)
        traces = workloads.counted(g, [0, 2], {x: (x, stop) for x in ("printed", "smooth")})[1]
        for rule, trace in traces.items():
            want = topk.top_k(g, [0, 2], 10, delta_rule=rule)[1]
            assert {(r[0], r[1]): r[4] for r in want}.items() <= {(r[0], r[1]): r[4] for r in trace}.items()
