"""SentencePiece encoding and decoding as weighted finite-state transducers in the tropical semiring.

Three machines are compiled from the model file. Weights add along a path, the least sum wins, and a missing arc weighs infinity.

* The normaliser is a sequential transducer over {blank, other}: dummy prefix, escaped blanks and the removal of extra blanks
  are read from the model's normaliser specification. A model with a character map of its own is refused.
* The lexicon is the closure of a trie: reading a piece's characters costs its negated score (in this model its merge rank), at
  whose end the piece is emitted. A character that is no piece by itself falls back to its UTF-8 byte pieces, at weight
  ``BYTE_WEIGHT`` each.
* The neighbour acceptor reads piece ids; its state is the last one. The model is a BPE model, and the path of least rank
  sum alone is not its segmentation. So the arc from piece a to piece b weighs nothing if merging their joined spelling by rank
  gives back exactly (a, b), and infinity otherwise. A segmentation whose neighbours are all stable under merging is the BPE one.

An input is composed with the machines lazily: a state of the composition is a place in the normalised text and a
state of the acceptor. ``shortest_path`` relaxes all arcs place by place, for any weights; ``only_path`` walks the same
composition where, as in a compiled model, a single path is finite. Inputs are cut before each run of blanks
(no piece crosses there, which is checked at compile time) and each distinct chunk is solved once per worker, in a cache of two
bounded generations.

Semantics. Null text is empty: no pieces. Decoding turns U+2581 back into blanks, drops the dummy prefix and joins byte pieces
as UTF-8, so every text without a literal U+2581 comes back unchanged. Whole texts are encoded. Columns other than id and text are
not read.
"""

from __future__ import annotations

import re
import zlib
from collections.abc import Iterator
from dataclasses import dataclass, field
from functools import lru_cache
from itertools import chain, pairwise

import numpy as np
from pyspark.sql import DataFrame

from .common import arrow_map, per_task

MODEL = "piece_bpe_32k.model"
BLANK = "▁"
ZERO, ONE = float("inf"), 0.0  # of the tropical semiring: no path, the empty path
BYTE_WEIGHT = 1e6
START, BYTES = -1, -2  # states of the acceptor without a piece
CACHE_CHUNKS = 250_000
CACHE_PAIRS = 2_000_000
_CHUNKS = re.compile(f"[ {BLANK}]*[^ {BLANK}]+|[ {BLANK}]+")


def plus(a: float, b: float) -> float:
    return a if a <= b else b


def times(a: float, b: float) -> float:
    return a + b


# -- the model file ----------------------------------------------------------------------------------------------------


def _fields(data: bytes) -> Iterator[tuple[int, int | bytes]]:
    """(number, value) of a protocol buffer message's fields: whole numbers, or bytes of nested ones and fixed widths."""
    at = 0

    def number() -> int:
        nonlocal at
        out = shift = 0
        while True:
            b = data[at]
            at += 1
            out |= (b & 127) << shift
            if b < 128:
                return out
            shift += 7

    while at < len(data):
        key = number()
        kind = key & 7
        if kind == 0:
            yield key >> 3, number()
            continue
        size = {1: 8, 5: 4}.get(kind) or number()
        yield key >> 3, data[at : at + size]
        at += size


@dataclass(frozen=True)
class NormaliserSpec:
    """What field 3 of a model says: its fields 2 (character map), 3 (dummy prefix), 4 (remove extra blanks), 5 (escape blanks)."""

    charsmap: bytes = b""
    dummy_prefix: bool = True
    remove_extra_blanks: bool = True
    escape_blanks: bool = True

    @classmethod
    def read(cls, model: bytes) -> NormaliserSpec:
        spec = next((v for k, v in _fields(model) if k == 3), b"")
        found = dict(_fields(spec))
        return cls(found.get(2, b""), bool(found.get(3, 1)), bool(found.get(4, 1)), bool(found.get(5, 1)))


# -- machines ----------------------------------------------------------------------------------------------------------


@dataclass
class Normaliser:
    """Arcs ``(state, is_blank) -> (prefix, copies the character, next state)``; states: start, in a word, blank pending."""

    arcs: dict[tuple[int, bool], tuple[str, bool, int]]
    blank: str

    @classmethod
    def compile(cls, spec: NormaliserSpec) -> Normaliser:
        if spec.charsmap:
            raise ValueError("a model with a character map is not supported")
        blank = BLANK if spec.escape_blanks else " "
        first = blank if spec.dummy_prefix else ""
        if spec.remove_extra_blanks:
            arcs = {(0, True): ("", False, 0), (0, False): (first, True, 1), (1, True): ("", False, 2), (1, False): ("", True, 1), (2, True): ("", False, 2), (2, False): (blank, True, 1)}
        else:
            arcs = {(0, True): (first + blank, False, 1), (0, False): (first, True, 1), (1, True): (blank, False, 1), (1, False): ("", True, 1)}
        return cls(arcs, blank)

    def run(self, text: str, state: int) -> str:
        if self.arcs[state, True] == (self.blank, False, state) and self.arcs[state, False] == ("", True, state):
            return text.replace(" ", self.blank).replace(BLANK, self.blank)  # both arcs lead back: the machine maps each character
        out = []
        for c in text:
            prefix, copied, state = self.arcs[state, c == " " or c == BLANK]
            out.append(prefix + c if copied else prefix)
        return "".join(out)


@dataclass
class Lexicon:
    """The closure of the trie of pieces. A node is [arc, children]; the arc, if any, emits a piece: (id, weight)."""

    root: dict[str, list] = field(default_factory=dict)
    byte_ids: dict[int, int] = field(default_factory=dict)

    def add(self, spelling: str, piece: int, weight: float) -> None:
        children, node = self.root, None
        for c in spelling:
            node = children.setdefault(c, [None, {}])
            children = node[1]
        node[0] = piece, weight

    def spelled(self, character: str) -> list[int]:
        return [self.byte_ids[b] for b in character.encode("utf-8", "surrogatepass")]

    def arcs(self, text: str, at: int) -> Iterator[tuple[int, float, int]]:
        """(end, weight, piece or ``BYTES``) of every way to read on from a place to the next return to the root."""
        node, end = self.root.get(text[at]), at + 1
        if node is None or node[0] is None:
            yield end, BYTE_WEIGHT * len(self.spelled(text[at])), BYTES
        while node is not None:
            if node[0] is not None:
                yield end, node[0][1], node[0][0]
            node, end = node[1].get(text[end]) if end < len(text) else None, end + 1


@dataclass
class Neighbours:
    """The bigram acceptor. States are piece ids, ``START`` and ``BYTES``, behind which anything may stand. Arcs are worked out as they
    are first asked for."""

    spelling: list[str]
    score: dict[str, float]
    known: dict[int, float] = field(default_factory=dict)

    def merged(self, spelling: str) -> list[str]:
        """Merges neighbours, best score first and leftmost on ties, until no two spell a piece."""
        parts, score = list(spelling), self.score
        scores = [score.get(a + b, -ZERO) for a, b in pairwise(parts)]
        while scores and (best := max(scores)) > -ZERO:
            at = scores.index(best)
            parts[at : at + 2] = [parts[at] + parts[at + 1]]
            del scores[at]
            if at:
                scores[at - 1] = score.get(parts[at - 1] + parts[at], -ZERO)
            if at < len(scores):
                scores[at] = score.get(parts[at] + parts[at + 1], -ZERO)
        return parts

    def weight(self, a: int, b: int) -> float:
        if a < 0 or b < 0:
            return ONE
        key = a * len(self.spelling) + b
        found = self.known.get(key)
        if found is None:
            x, y = self.spelling[a], self.spelling[b]
            found = self.known[key] = ONE if self.merged(x + y) == [x, y] else ZERO
        return found


def shortest_path(text: str, lexicon: Lexicon, neighbours: Neighbours) -> tuple[float, list[int]]:
    """Weight and ids of the least path through (text o lexicon o neighbours). Every state of finite weight is kept: for each
    place, the acceptor's states with the least weight so far, the place before and the state there. The walk of ``Lexicon.arcs`` and
    the lookup of ``Neighbours.weight`` are written out, as this is the inner loop."""
    n, root, known, width = len(text), lexicon.root, neighbours.known, len(neighbours.spelling)
    places: list[dict[int, tuple[float, int, int]] | None] = [None] * (n + 1)
    places[0] = {START: (ONE, -1, START)}
    for at in range(n):
        states = places[at]
        if states is None:
            continue
        node, end = root.get(text[at]), at + 1
        if node is None or node[0] is None:
            weight = BYTE_WEIGHT * len(lexicon.spelled(text[at]))
            for last, entry in states.items():
                _relax(places, end, BYTES, times(entry[0], weight), at, last)
        for last, (sofar, *_) in states.items():
            on, end, row = node, at + 1, last * width
            while on is not None:
                arc = on[0]
                if arc is not None:
                    piece = arc[0]
                    step = ONE if last < 0 else known.get(row + piece)
                    if step is None:
                        step = neighbours.weight(last, piece)
                    if step != ZERO:
                        _relax(places, end, piece, times(sofar, arc[1]), at, last)
                if end == n:
                    break
                on, end = on[1].get(text[end]), end + 1
    state, (total, *_) = min(places[n].items(), key=lambda x: x[1][0])
    out: list[int] = []
    at = n
    while at > 0:
        _, start, before = places[at][state]
        out += [state] if state >= 0 else reversed(lexicon.spelled(text[start]))
        at, state = start, before
    out.reverse()
    return total, out


def only_path(text: str, lexicon: Lexicon, neighbours: Neighbours) -> list[int]:
    """The ids of ``shortest_path`` for a compiled model, by a search of the same composition in another order: depth first, longest
    arc first, over arcs of finite weight. With merge-stable neighbours one path alone is finite, so the first found is the least. A state
    (place, piece) that leads nowhere is entered once."""
    n, root, known, width = len(text), lexicon.root, neighbours.known, len(neighbours.spelling)
    dead: set[tuple[int, int]] = set()
    path, options = [(0, START)], []
    while True:
        at, last = path[-1]
        if len(options) < len(path):  # a state just entered
            arcs = []
            node, end = root.get(text[at]), at + 1
            if node is None or node[0] is None:
                arcs.append((end, BYTES))
            while node is not None:
                if node[0] is not None:
                    arcs.append((end, node[0][0]))
                if end == n:
                    break
                node, end = node[1].get(text[end]), end + 1
            options.append(arcs)
        arcs = options[-1]
        while arcs:
            to = arcs.pop()
            piece = to[1]
            if last >= 0 and piece >= 0:
                step = known.get(last * width + piece)
                if step is None:
                    step = neighbours.weight(last, piece)
                if step == ZERO:
                    continue
            if to not in dead:
                path.append(to)
                break
        else:
            dead.add(path.pop())
            options.pop()
            continue
        if to[0] == n:
            out: list[int] = []
            for (start, _), (_, state) in pairwise(path):
                out += [state] if state >= 0 else lexicon.spelled(text[start])
            return out


def _relax(places: list, end: int, state: int, total: float, at: int, last: int) -> None:
    target = places[end]
    if target is None:
        places[end] = {state: (total, at, last)}
    elif state not in target or plus(total, target[state][0]) < target[state][0]:
        target[state] = total, at, last


class PieceTransducer:
    def __init__(self, path: str | None = None) -> None:
        from silofd import _tokenizer_assets
        import sentencepiece

        path = path or _tokenizer_assets.path(MODEL)
        sp = sentencepiece.SentencePieceProcessor(model_file=path)
        with open(path, "rb") as f:
            self.spec = NormaliserSpec.read(f.read())
        self.normaliser = Normaliser.compile(self.spec)
        n = sp.get_piece_size()
        spelling = [sp.id_to_piece(i) for i in range(n)]
        self.byte_of = {i: int(spelling[i][3:5], 16) for i in range(n) if sp.is_byte(i)}
        self.lexicon = Lexicon(byte_ids={b: i for i, b in self.byte_of.items()})
        silent = {i for i in range(n) if sp.is_control(i) or sp.is_unknown(i) or sp.is_unused(i)}
        score: dict[str, float] = {}
        self.joined: set[str] = set()  # characters that stand side by side in some piece
        for i, piece in enumerate(spelling):
            if i in silent or i in self.byte_of:
                continue
            if re.search(f"[^{BLANK}]{BLANK}", piece):
                raise ValueError(f"piece {piece!r} crosses a chunk border")
            score[piece] = sp.get_score(i)
            self.lexicon.add(piece, i, -score[piece])
            self.joined.update(a + b for a, b in pairwise(piece))
        self.neighbours = Neighbours(spelling, score)
        self.written = [b"" if i in silent else bytes([self.byte_of[i]]) if i in self.byte_of else spelling[i].encode() for i in range(n)]
        self.solved: dict[str, tuple[int, ...]] = {}
        self.chunks: dict[str, tuple[int, ...]] = {}
        self.older: dict[str, tuple[int, ...]] = {}

    def parts(self, chunk: str) -> list[str]:
        """Cut where no piece holds the two characters side by side: nothing merges across such a place."""
        out, start, joined = [], 0, self.joined
        for k in range(1, len(chunk)):
            if chunk[k - 1 : k + 1] not in joined:
                out.append(chunk[start:k])
                start = k
        out.append(chunk[start:])
        return out

    def chunk(self, raw: str, state: int) -> tuple[int, ...]:
        """The ids of one chunk of raw text, which the normaliser meets in the given state. (Tuples of numbers are no work for the collector.)"""
        out, known = [], self.solved
        text = self.normaliser.run(raw, state)
        for part in self.parts(text) if text else []:
            if (ids := known.get(part)) is None:
                ids = known[part] = tuple(only_path(part, self.lexicon, self.neighbours))
            out += ids
        return tuple(out)

    def encode(self, text: str | None) -> list[int]:
        known = self.chunks
        if len(known) > CACHE_CHUNKS:
            self.older, self.chunks = known, {}
            known = self.chunks
            self.solved.clear()
        if len(self.neighbours.known) > CACHE_PAIRS:
            self.neighbours.known.clear()
        found = _CHUNKS.findall(text or "")
        if not found:
            return []
        for raw in set(found[1:]).difference(known):
            ids = self.older.get(raw)
            known[raw] = self.chunk(raw, 1) if ids is None else ids
        return list(self.chunk(found[0], 0)) + list(chain.from_iterable(map(known.__getitem__, found[1:])))

    def decode(self, ids: list[int]) -> str:
        text = b"".join(map(self.written.__getitem__, ids)).decode("utf-8", "replace").replace(BLANK, " ")
        return text[1:] if self.spec.dummy_prefix and text.startswith(" ") else text


@lru_cache(1)
def transducer(path: str | None = None) -> PieceTransducer:
    """One per worker process, so that its caches outlive a task."""
    return PieceTransducer(path)


def encode(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", model: str | None = None) -> DataFrame:
    """id and the array of piece ids."""

    @per_task
    def factory():
        machine = transducer(model)
        return lambda ids, texts: {id_col: ids, "pieces": [machine.encode(t) for t in texts]}

    return arrow_map(docs, [id_col, text_col], f"{id_col} {docs.schema[id_col].dataType.simpleString()}, pieces array<int>", factory)


def decode(encoded: DataFrame, id_col: str = "doc_id", pieces_col: str = "pieces", model: str | None = None) -> DataFrame:
    """id and the text of an array of piece ids (null: empty)."""

    @per_task
    def factory():
        machine = transducer(model)
        return lambda ids, pieces: {id_col: ids, "text": [machine.decode(p or []) for p in pieces]}

    return arrow_map(encoded, [id_col, pieces_col], f"{id_col} {encoded.schema[id_col].dataType.simpleString()}, text string", factory)


def round_trip(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", model: str | None = None) -> DataFrame:
    """id, n_pieces, n_byte_pieces, ids_crc32 (unsigned, little-endian 32-bit ids), restored (decoding gives the text back)."""

    @per_task
    def factory():
        machine = transducer(model)
        is_byte = np.zeros(len(machine.written), bool)
        is_byte[list(machine.byte_of)] = True

        def work(ids: list, texts: list) -> dict[str, list]:
            found = [np.array(machine.encode(t), "<u4") for t in texts]
            return {
                id_col: ids,
                "n_pieces": [len(f) for f in found],
                "n_byte_pieces": [int(is_byte[f].sum()) for f in found],
                "ids_crc32": [zlib.crc32(f.tobytes()) for f in found],
                "restored": [machine.decode(f) == (t or "") for f, t in zip(found, texts, strict=True)],
            }

        return work

    return arrow_map(docs, [id_col, text_col], f"{id_col} {docs.schema[id_col].dataType.simpleString()}, n_pieces long, n_byte_pieces long, ids_crc32 long, restored boolean", factory)
