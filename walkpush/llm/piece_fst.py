"""SentencePiece encoding and decoding as a weighted finite-state transducer.

Three machines are compiled from the vocabulary. The normaliser puts the mark U+2581 before a text and for each space.
The pieces' machine is a tree of states with an arc for each next character; where a piece ends it writes its id and
returns to the root, at the weight of the piece (less its score). Byte fallback reads a character that no piece spells
and writes its UTF-8 byte pieces, at more than any piece weighs. The three are composed with an input: the result has a
state for each place and last piece, and an arc for each piece that fits there. A vocabulary of merges also forbids some
neighbours, those that would have merged otherwise: such an arc weighs infinity, as does a piece that its own text does
not merge into. The shortest path in the tropical semiring, by relaxing the arcs of the composition from left to right,
is then the library's own segmentation. Weights of neighbours are found on demand and kept.

No piece holds the mark after another character, so an input falls into independent segments at marks (and at line
feeds, which no piece holds): workers keep the paths of segments they have met, in a bounded cache, and a text is the
concatenation of its segments' paths. Decoding runs the inverse machine.

Cases: a null or empty text has no ids; a text's own U+2581 is read as a space; unknown characters become bytes;
very long words are linear in their length; repeated rows are alike; other columns are not read.
"""

from __future__ import annotations

import re
import struct
import zlib

import numpy as np
from pyspark.sql import DataFrame, SparkSession, functions as F, types as T

from walkpush.llm.common import annotate, at_work, prepare, table

MARK = "▁"
#: Segments of each of the two generations that are kept.
MOST_CACHED = 350_000
MOST_PAIRS = 2_000_000
_INFINITE = float("inf")
#: The state after byte pieces, which never merge.
_BYTES = -1
_FREE: dict[int, float] = {}


def _relaxed(there: list[tuple], new: tuple) -> list[tuple]:
    """The states of a place with one more arc into it: of each last piece the cheapest."""
    same = [x for x in there if x[1] == new[1]]
    return there if same and same[0][0] <= new[0] else [*(x for x in there if x[1] != new[1]), new]


class Transducer:
    """vocabulary: (piece, score, kind) by id, kind one of piece, byte, control."""

    def __init__(self, vocabulary: list[tuple[str, float, str]]) -> None:
        self.ids = {p: i for i, (p, _, kind) in enumerate(vocabulary) if kind == "piece"}
        self.pieces = [p for p, _, _ in vocabulary]
        self.scores = [s for _, s, _ in vocabulary]
        self.longest = max(map(len, self.ids), default=1)
        self.fallback = [0] * 256
        self.texts = [b""] * len(vocabulary)
        for i, (p, _, kind) in enumerate(vocabulary):
            if kind == "byte":
                self.fallback[int(p[3:5], 16)] = i
                self.texts[i] = bytes([int(p[3:5], 16)])
            elif kind == "piece":
                self.texts[i] = p.replace(MARK, " ").encode()
        alone = {c for p in self.ids for c in p} & {"\n"}
        if alone or any(MARK in p.lstrip(MARK) for p in self.ids):
            raise ValueError("pieces cross segment borders in this vocabulary")
        self.cut = re.compile(f"{MARK}+[^{MARK}\n]*|[^{MARK}\n]+|\n")
        self.rank = {p: self.scores[i] for p, i in self.ids.items()}.get
        #: Weights between neighbours, by the left one and the right one, as far as they have been asked for.
        self.weights: dict[int, dict[int, float]] = {}
        self.pairs = 0
        self.met: dict[str, bytes] = {}
        self.older: dict[str, bytes] = {}
        self._compile()

    def _compile(self) -> None:
        """The three machines: a translation, a tree (arcs by state, and the piece that ends at a state), a byte table."""
        self.normaliser = str.maketrans({" ": MARK})
        self.root: dict[str, list] = {}  # a state is its arcs: character -> [next state, the piece that ends there or -1]
        for piece, i in self.ids.items():
            state = self.root
            for c in piece:
                state, arc = state.setdefault(c, [{}, -1])[0], state[c]
            arc[1] = i if self.whole(i) else -1  # one that its own text does not merge into weighs infinity
        self.own = [-s for s in self.scores]
        self.byte_weight = 1 - min(self.scores, default=0.0)

    def compose(self, segment: str) -> list[list[tuple[int, int, float]]]:
        """The composition with a segment: for each place the arcs that begin there, (end, piece, weight); a byte arc where no piece spells the character."""
        out = []
        for i in range(len(segment)):
            here, state, j = [], self.root, i
            for c in segment[i:]:
                arc = state.get(c)
                if arc is None:
                    break
                j, state = j + 1, arc[0]
                if arc[1] >= 0:
                    here.append((j, arc[1], self.own[arc[1]]))
            if not here or here[0][0] != i + 1:
                here.append((i + 1, _BYTES, self.byte_weight * len(segment[i].encode())))
            out.append(here)
        return out

    def merges_across(self, text: str, border: int) -> bool:
        """Whether the vocabulary's merges of a short text (best score first, leftmost among equals) ever join what stands before and after the border."""
        rank, parts = self.rank, list(text)
        best = [rank(x + y, -_INFINITE) for x, y in zip(parts, parts[1:], strict=False)]
        while best and (top := max(best)) > -_INFINITE:
            i = best.index(top)
            if i + 1 == border:
                return True
            parts[i : i + 2] = [parts[i] + parts[i + 1]]
            del best[i]
            border -= i + 1 < border
            if i:
                best[i - 1] = rank(parts[i - 1] + parts[i], -_INFINITE)
            if i < len(best):
                best[i] = rank(parts[i] + parts[i + 1], -_INFINITE)
        return len(parts) > 1 if not border else False

    def weight(self, left: int, right: int) -> float:
        """Between two neighbouring pieces: infinite where they would not stay apart."""
        row = self.weights.setdefault(left, {})
        w = row.get(right)
        if w is None:
            if self.pairs > MOST_PAIRS:
                for x in self.weights.values():
                    x.clear()
                self.pairs = 0
            a, b = self.pieces[left], self.pieces[right]
            w = row[right] = _INFINITE if self.merges_across(a + b, len(a)) else 0.0
            self.pairs += 1
        return w

    def whole(self, piece: int) -> bool:
        """Whether a piece's own text merges into it."""
        return len(self.pieces[piece]) == 1 or not self.merges_across(self.pieces[piece], 0)

    def path(self, segment: str) -> list[int]:
        """Ids on the shortest path of the composition with one segment, whose arcs are made as they are relaxed."""
        n, root, own, weights = len(segment), self.root, self.own, self.weights
        #: By place the states reached, (cost, last piece, place before, state there); mostly there is one.
        best: list[list[tuple] | None] = [None] * (n + 1)
        best[0] = [(0.0, _BYTES, 0, None)]
        for i in range(n):
            if best[i] is None:
                continue
            for at in best[i]:
                cost, before = at[0], at[1]
                row = weights.get(before, _FREE)
                arcs, j, spelled = root, i, False
                for c in segment[i:]:
                    arc = arcs.get(c)
                    if arc is None:
                        break
                    j += 1
                    arcs, piece = arc
                    if piece < 0:
                        continue
                    spelled = spelled or j == i + 1
                    if before != _BYTES:
                        between = row.get(piece)
                        if between is None:
                            between = self.weight(before, piece)
                            row = weights[before]
                        if between:  # infinite
                            continue
                    there = best[j]
                    if there is None:
                        best[j] = [(cost + own[piece], piece, i, at)]
                    else:
                        best[j] = _relaxed(there, (cost + own[piece], piece, i, at))
                if not spelled:
                    best[i + 1] = _relaxed(best[i + 1] or [], (cost + self.byte_weight * len(segment[i].encode()), _BYTES, i, at))
        ids: list[int] = []
        at, j = min(best[n], key=lambda x: x[0]), n
        while j:
            _, state, i, before = at
            ids.extend(reversed([self.fallback[b] for b in segment[i:j].encode()]) if state == _BYTES else [state])
            at, j = before, i
        return ids[::-1]

    def normalise(self, text: str) -> str:
        return MARK + text.translate(self.normaliser) if text else ""

    def segments(self, text: str) -> list[str]:
        """The independent segments of a text, normalised."""
        if not text or "  " in text or MARK in text or text[0] == " ":  # marks in a row belong together
            return self.cut.findall(self.normalise(text))
        out: list[str] = []
        for line in text.split("\n"):
            words = line.split(" ")
            if out:
                out.append("\n")
                out += words[:1] if words[0] else ()
            else:
                out.append(MARK + words[0])
            out += [MARK + w for w in words[1:]]
        return out

    def encode(self, text: str) -> np.ndarray:
        """Ids as unsigned 32-bit integers."""
        met, older, parts = self.met, self.older, []
        for s in self.segments(text):
            p = met.get(s)
            if p is None:
                p = older.get(s)
                if p is None:
                    path = self.path(s)
                    p = struct.pack(f"<{len(path)}I", *path)
                if len(s) <= 64:
                    met[s] = p
            parts.append(p)
        if len(met) > MOST_CACHED:
            self.met, self.older = {}, met
        return np.frombuffer(b"".join(parts), "<u4")

    def decode(self, ids: np.ndarray) -> str:
        texts = self.texts
        return b"".join([texts[i] for i in ids.tolist()])[1:].decode(errors="replace")


def vocabulary_of(path: str | None = None) -> list[tuple[str, float, str]]:
    """Pieces, scores and kinds of a SentencePiece model file."""
    from walkpush import _tokenizer_assets
    import sentencepiece

    sp = sentencepiece.SentencePieceProcessor(model_file=path or _tokenizer_assets.path("piece_bpe_32k.model"))
    kind = lambda i: "byte" if sp.is_byte(i) else "control" if sp.is_control(i) or sp.is_unknown(i) or sp.is_unused(i) else "piece"
    return [(sp.id_to_piece(i), sp.get_score(i), kind(i)) for i in range(sp.get_piece_size())]


def _transducer(shared) -> Transducer:
    key, vocabulary = shared.value
    return at_work(("transducer", key), lambda: Transducer(vocabulary))


def _shared(spark: SparkSession, path: str | None):
    vocabulary = vocabulary_of(path)
    return prepare(spark).sparkContext.broadcast((zlib.crc32(repr(vocabulary).encode()), vocabulary))


def encoded(docs: DataFrame, keep: list[str], path: str | None = None, ids: bool = True) -> DataFrame:
    """`keep` columns, ids (array, unless left out), n_tokens, n_byte_pieces, ids_crc32 and round_trip (decoded equals the text)."""
    shared = _shared(docs.sparkSession, path)
    fields = [("ids", T.ArrayType(T.IntegerType()))] * ids + [("n_tokens", T.LongType()), ("n_byte_pieces", T.LongType()), ("ids_crc32", T.LongType()), ("round_trip", T.BooleanType())]

    def make():
        machine = _transducer(shared)
        is_byte = np.zeros(len(machine.pieces), bool)
        is_byte[machine.fallback] = True

        def rows(texts):
            made = []
            for t in texts:
                text = (t or b"").decode()
                got = machine.encode(text)
                row = (len(got), int(is_byte[got].sum()), zlib.crc32(got.tobytes()), machine.decode(got) == text.replace(MARK, " "))
                made.append(((got.astype(np.int32),) if ids else ()) + row)
            return [list(c) for c in zip(*made, strict=True)] if made else [[] for _ in fields]

        return rows

    return annotate(docs, keep, "text", fields, make)


def decoded(rows: DataFrame, keep: list[str], path: str | None = None) -> DataFrame:
    """`keep` columns and text, decoded from the column ids."""
    shared = _shared(rows.sparkSession, path)

    @F.pandas_udf(T.StringType())
    def text(ids):
        import pandas as pd

        machine = _transducer(shared)
        return pd.Series([None if i is None else machine.decode(np.asarray(i, np.int64)) for i in ids])

    return rows.select(*keep, text("ids").alias("text"))


def op8_pieces(spark: SparkSession, sf_dir: str) -> DataFrame:
    return encoded(table(spark, sf_dir, "documents"), ["doc_id"], ids=False)
