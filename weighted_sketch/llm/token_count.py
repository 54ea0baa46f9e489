"""Token counts from a subword tokenizer compiled to a deterministic finite-state transducer.

The model file is read here; no tokenizer library takes part. Byte-pair merging has a local form: a sequence of pieces is the
encoding of a text if and only if each piece and each pair of neighbours encodes to itself. So the encoding of a
prefix ends in the one piece that fits the last piece of the prefix before it, and a state needs to know only the places from which a
piece may still grow: for each, the trie node of the characters read since, the piece that ends there and the tokens counted since.
A transition reads a character and emits by how much the number of tokens changes, which may be negative when pieces are joined.
States are made when they are first met, in tables over bytes of a bounded size; what no longer fits the tables is
read by the same transitions without them.

No piece goes from a character into a space behind it, so a space behind a character leads to the same state from everywhere.
Texts are read in chunks side by side. A chunk that begins at such a space is a constant map from entry state to exit state; others
are maps of the states that may enter them. The maps compose through a parallel prefix scan (in doubling steps), which gives the state in which
each chunk is entered.

Edge cases: null and empty texts have no tokens; the tokenizer's space symbol in a text is a space, as in the library; bytes that are
no UTF-8 count as replacement characters.
"""

from __future__ import annotations

import struct
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import textnum as tn

SPACE = "▁"
#: States of the tables, bytes of a chunk, and entries of each memory of compiled facts.
STATES = 1 << 16
CHUNK = 256
MEMORY = 1 << 20
LIMIT = 4096
#: Stands between texts; no UTF-8 text has this byte.
BETWEEN = 0xFF
#: Piece types of the model file.
NORMAL, UNKNOWN, CONTROL, BYTE = 1, 2, 3, 6
#: Trie nodes with at most this many pieces below are told apart by the pieces that fit, not by what stands before them.
FEW = 8


def _varint(data: bytes, at: int) -> tuple[int, int]:
    value = shift = 0
    while True:
        b = data[at]
        value |= (b & 0x7F) << shift
        at, shift = at + 1, shift + 7
        if b < 0x80:
            return value, at


def message(data: bytes) -> Iterator[tuple[int, int | bytes]]:
    """(field number, value) of a protocol buffer message."""
    at = 0
    while at < len(data):
        key, at = _varint(data, at)
        kind = key & 7
        if kind == 0:
            value, at = _varint(data, at)
        else:
            size = {1: 8, 5: 4}.get(kind)
            if kind == 2:
                size, at = _varint(data, at)
            if size is None:
                raise ValueError("not a model file")
            value, at = data[at : at + size], at + size
        yield key >> 3, value


class Pieces:
    """The merges of a model file: pieces with their scores, as a trie of characters."""

    def __init__(self, model: bytes):
        self.score: dict[str, float] = {}
        parts = list(message(model))
        trainer, normalizer = (dict(message(next((v for k, v in parts if k == n), b""))) for n in (2, 3))
        if trainer.get(3, 1) != 2 or not trainer.get(35, 0) or trainer.get(24, 0):
            raise ValueError("only byte-pair models with byte fallback and spaces before words can be compiled")
        if normalizer.get(2) or not normalizer.get(3, 1) or normalizer.get(4, 1) or not normalizer.get(5, 1):
            raise ValueError("only texts that are kept as they are, with one space put before, can be compiled")
        for k, v in parts:
            if k == 1:
                piece = dict(message(v))
                kind = piece.get(3, NORMAL)
                if kind == NORMAL:
                    self.score[piece[1].decode()] = struct.unpack("<f", piece.get(2, b"\0\0\0\0"))[0]
                elif kind not in (UNKNOWN, CONTROL, BYTE):
                    raise ValueError("user-defined and unused pieces can't be compiled")
        self.alphabet = {c for p in self.score for c in p}
        if not self.alphabet <= self.score.keys():
            raise ValueError("a piece has a character that is no piece")
        if any(SPACE in p.lstrip(SPACE) for p in self.score):
            raise ValueError("a piece holds a space behind a character; texts cannot be cut at spaces")
        self.child: dict[tuple[int, str], int] = {}
        self.text, self.is_piece, self.below = [""], [False], [0]
        for p in self.score:
            path = [0]
            for i, c in enumerate(p):
                to = self.child.get((path[-1], c))
                if to is None:
                    to = self.child[path[-1], c] = len(self.text)
                    self.text.append(p[: i + 1])
                    self.is_piece.append(False)
                    self.below.append(0)
                path.append(to)
            self.is_piece[path[-1]] = True
            for node in path[:-1]:
                self.below[node] += 1
        self.children: dict[int, list[int]] = {}
        for (node, _), to in self.child.items():
            self.children.setdefault(node, []).append(to)
        self._fits: dict[tuple[int, int], bool] = {}

    def merged(self, text: str) -> list[str]:
        """The pieces of a short text: the best-scored pair of neighbours first, of equals the leftmost."""
        out = list(text)
        while len(out) > 1:
            best, at = None, -1
            for i in range(len(out) - 1):
                s = self.score.get(out[i] + out[i + 1])
                if s is not None and (best is None or s > best):
                    best, at = s, i
            if best is None:
                break
            out[at : at + 2] = [out[at] + out[at + 1]]
        return out

    def fits(self, before: int, piece: int) -> bool:
        """Whether a piece may follow another one (0: a place that no piece grows across)."""
        key = (before, piece)
        known = self._fits.get(key)
        if known is None:
            pair = [self.text[before], self.text[piece]] if before else [self.text[piece]]
            if len(self._fits) >= MEMORY:
                self._fits.clear()
            known = self._fits[key] = self.merged("".join(pair)) == pair
        return known

    def pieces_below(self, node: int) -> list[int]:
        out, todo = [], list(self.children.get(node, ()))
        while todo:
            n = todo.pop()
            if self.is_piece[n]:
                out.append(n)
            todo += self.children.get(n, ())
        return out


#: A state: the open places (trie node, piece before, tokens since) from far to near, and the last piece (0: none that matters).
State = tuple[tuple[tuple[int, int, int], ...], int]
FRESH: State = ((), 0)


class Transducer:
    """A compiled tokenizer; it grows while it counts, and its counts never depend on how far it has grown."""

    def __init__(self, model: bytes, states: int = STATES):
        self.pieces = Pieces(model)
        self.limit = states
        # transitions over bytes; 0: not made, 1: between texts. A state within a character is (state, bytes read of it)
        self.next = np.zeros((states, 256), np.uint16)
        self.emits = np.zeros((states, 256), np.int8)
        self.keys: list = [None, (FRESH, b"")]
        self.ids: dict = {(FRESH, b""): 1}
        self.classes: dict[tuple[int, int], int] = {}
        self.alike: dict[tuple, int] = {}
        self.steps: dict[tuple[State, str], tuple[State, int]] = {}

    def _open(self, node: int, before: int) -> int | None:
        """What stands before an open place, the same for all that let the same pieces grow; None if none can."""
        p = self.pieces
        if not p.below[node] or p.below[node] > FEW:
            return before if p.below[node] else None
        key = (node, before)
        if key not in self.classes:
            if len(self.classes) >= MEMORY:
                self.classes.clear()
                self.alike.clear()
            grown = tuple(t for t in p.pieces_below(node) if p.fits(before, t))
            self.classes[key] = self.alike.setdefault((node, grown), before) if grown else -1
        known = self.classes[key]
        return None if known < 0 else known

    def step(self, state: State, char: str) -> tuple[State, int]:
        """(state behind a character, tokens emitted by it)."""
        known = self.steps.get((state, char))
        if known is not None:
            return known
        p = self.pieces
        opens, last = state
        if char not in p.alphabet:
            out = FRESH, len(char.encode())
        else:
            if char == SPACE and not p.text[last].endswith(SPACE):
                opens, last = (), 0  # no piece grows from a character into a space
            kept, found = [], None
            for node, before, since in (*opens, (0, last, 0)):
                to = p.child.get((node, char))
                if to is None:
                    continue
                if p.is_piece[to] and found is None and p.fits(before, to):
                    found = to, since + 1
                own = self._open(to, before)
                if own is not None:
                    kept.append((to, own, since))
            piece, emitted = found
            out = (tuple((n, b, s - emitted) for n, b, s in kept), piece), emitted
        if len(self.steps) >= MEMORY:
            self.steps.clear()
        self.steps[state, char] = out
        return out

    def id_of(self, key: tuple[State, bytes]) -> int:
        """The number of a state; numbers beyond the tables hold for one call of count."""
        known = self.ids.get(key)
        if known is None:
            known = self.ids[key] = len(self.keys)
            self.keys.append(key)
        return known

    def walk(self, text: bytes, at: int, end: int, state: int, emitted: np.ndarray) -> tuple[int, int]:
        """Read on from a place without a transition to the next space behind a character, making transitions on the way."""
        key = self.keys[state]
        while at < end:
            b = text[at]
            if b == BETWEEN:
                after, n = (FRESH, b""), 0
            elif key[1] or b >= 0x80:
                part = key[1] + text[at : at + 1]
                whole = 2 if part[0] < 0xE0 else 3 if part[0] < 0xF0 else 4
                if len(part) < whole:
                    after, n = (key[0], part), 0
                else:
                    to, n = self.step(key[0], part.decode())
                    after = to, b""
            else:
                to, n = self.step(key[0], SPACE if b == 32 else chr(b))
                after = to, b""
            if state < self.limit and (len(self.keys) < self.limit or self.ids.get(after, self.limit) < self.limit):
                self.next[state, b] = self.id_of(after)
                self.emits[state, b] = n
            emitted[at] = n
            reset = b == BETWEEN or (b == 32 and at > 0 and text[at - 1] != 32)
            state, key, at = self.id_of(after), after, at + 1
            if reset and state < self.limit:
                break
        return at, state

    def read(self, text: np.ndarray, data: bytes, first: np.ndarray, end: np.ndarray, state: np.ndarray, emitted: np.ndarray) -> np.ndarray:
        """The exit states of chunks [first, end) entered in given states; emitted gets the tokens of each byte."""
        out, lane = state.astype(np.int64), np.arange(len(first))
        at, now = first.copy(), out.copy()
        table, emits = self.next.ravel(), self.emits.ravel()
        while len(lane):
            waiting = []
            beyond = now >= self.limit
            if beyond.any():
                waiting.append((lane[beyond], at[beyond], now[beyond]))
                lane, at, now = lane[~beyond], at[~beyond], now[~beyond]
            while len(lane):
                key = now * 256 + text[at]
                to = table[key]
                emitted[at] = emits[key]
                lost = to == 0
                if lost.any():
                    waiting.append((lane[lost], at[lost], now[lost]))
                at = at + 1
                now = to.astype(np.int64)
                over = at == end[lane]
                over &= ~lost
                if over.any():
                    out[lane[over]] = now[over]
                gone = over | lost
                if gone.any():
                    lane, at, now = lane[~gone], at[~gone], now[~gone]
            if not waiting:
                break
            lane, at, now = (np.concatenate(x) for x in zip(*waiting, strict=True))
            for i in range(len(lane)):
                if now[i] < self.limit and (known := self.next[now[i], data[at[i]]]):  # made by another chunk meanwhile
                    emitted[at[i]] = self.emits[now[i], data[at[i]]]
                    at[i], now[i] = at[i] + 1, known
                else:
                    at[i], now[i] = self.walk(data, int(at[i]), int(end[lane[i]]), int(now[i]), emitted)
            over = at == end[lane]
            out[lane[over]] = now[over]
            lane, at, now = lane[~over], at[~over], now[~over]
        return out

    def count(self, raw: np.ndarray, offsets: np.ndarray) -> np.ndarray:
        """Tokens of each of a run of texts."""
        for key in self.keys[self.limit :]:
            del self.ids[key]
        del self.keys[self.limit :]
        n_docs = len(offsets) - 1
        some = np.flatnonzero(np.diff(offsets))
        out = np.zeros(n_docs, np.int64)
        if not len(some):
            return out
        # before each text the byte between texts and the space that the tokenizer puts there
        text = np.insert(raw, np.repeat(offsets[some], 2), np.tile(np.array([BETWEEN, 32], np.uint8), len(some)))
        starts = offsets[some] + 2 * np.arange(len(some))
        data, n = text.tobytes(), len(text)
        space = text == 32
        reset = np.concatenate([[0], np.flatnonzero(space[1:] & ~space[:-1]) + 1])
        cut = np.arange(0, n, CHUNK)
        at = np.searchsorted(reset, cut)
        aligned = reset[np.minimum(at, len(reset) - 1)]
        constant = (at < len(reset)) & (aligned < cut + CHUNK)
        inside = cut.copy()
        for _ in range(3):  # to the first byte of a character
            inside += (inside < n) & ((text[np.minimum(inside, n - 1)] & 0xC0) == 0x80)
        first = np.where(constant, aligned, inside)
        keep = first < n
        first, constant = first[keep], constant[keep]
        end = np.concatenate([first[1:], [n]])
        whole = end > first
        first, constant, end = first[whole], constant[whole], end[whole]
        emitted = np.zeros(n, np.int8)
        exits = self.read(text, data, first, end, np.ones(len(first), np.int64), emitted)
        if not constant.all():
            self._compose(text, data, first, end, constant, exits, emitted)
        total = np.concatenate([[0], np.cumsum(emitted, dtype=np.int64)])
        out[some] = total[np.concatenate([starts[1:], [n]])] - total[starts]
        return out

    def _compose(self, text, data, first, end, constant, exits, emitted) -> None:
        """Read the chunks that are no constant maps in the states in which they are really entered.

        Each such chunk's map is known for a few entry states; where the scan meets one for which it is not, it is read in that state.
        """
        n = len(first)
        entry, leave = np.full((n, 1), -1, np.int64), exits[:, None].copy()
        entry[~constant, 0] = 1
        wanted = np.flatnonzero(~constant)
        state = exits[wanted - 1]  # the first chunk is constant
        read_in = np.ones(n, np.int64)
        while len(wanted):
            slot = np.full(n, -1, np.int64)
            slot[wanted] = state
            more = np.full(n, -1, np.int64)
            more[wanted] = self.read(text, data, first[wanted], end[wanted], state, emitted)
            read_in[wanted] = state
            entry, leave = np.column_stack([entry, slot]), np.column_stack([leave, more])
            entered = scan_entries(entry, leave, constant)
            open_ = ~constant & (entered >= 0) & (read_in != entered)
            known = (entry == entered[:, None]).any(1)
            again = np.flatnonzero(open_ & known & (entered >= 0))
            if len(again):  # emissions of the real entry state
                self.read(text, data, first[again], end[again], entered[again], emitted)
                read_in[again] = entered[again]
            wanted = np.flatnonzero(open_ & ~known)
            state = entered[wanted]


def scan_entries(entry: np.ndarray, leave: np.ndarray, constant: np.ndarray) -> np.ndarray:
    """The state in which each chunk is entered, by a prefix scan of the chunks' maps; -1 behind a map that isn't known there.

    entry, leave: (chunks, known entry states) with -1 where there is none; a constant chunk leaves in leave[:, 0] from anywhere.
    A scan step joins each map to that of the chunks before it, twice as many as in the step before.
    """
    n, k = entry.shape
    domain, result = entry.copy(), leave.copy()  # of the maps joined so far: from the first chunk's entry to the last one's exit
    fixed, value = constant.copy(), np.where(constant, leave[:, 0], -1)
    reach = 1
    while reach < n and not fixed.all():
        todo = np.flatnonzero(~fixed[reach:]) + reach
        if not len(todo):
            break
        before = todo - reach
        own_domain, own_result = domain[todo], result[todo]
        through = lambda x, d, r: np.where((d == x[:, None]) & (x[:, None] >= 0), r, -1).max(1)  # noqa: E731  the map at x
        from_fixed = through(value[before], own_domain, own_result)
        joined = np.stack([through(result[before][:, j], own_domain, own_result) for j in range(k)], 1)
        new_fixed = fixed[before]
        domain[todo] = np.where(new_fixed[:, None], -1, domain[before])
        result[todo] = np.where(new_fixed[:, None], -1, joined)
        value[todo] = np.where(new_fixed, from_fixed, -1)
        fixed[todo] = new_fixed
        reach *= 2
    return np.concatenate([[1], value[:-1]])


_COMPILED: dict[bytes, Transducer] = {}


def transducer(model: bytes) -> Transducer:
    """One transducer for each process and model."""
    if model not in _COMPILED:
        _COMPILED.clear()
        _COMPILED[model] = Transducer(model)
    return _COMPILED[model]


def default_model() -> str:
    from weighted_sketch import _tokenizer_assets

    return _tokenizer_assets.path("piece_bpe_32k.model")


def _valid(column: pa.Array) -> pa.Array:
    """The texts, with bytes that are no UTF-8 replaced."""
    try:
        column.validate(full=True)
        return column
    except pa.ArrowInvalid:
        return pa.array([None if x is None else x.decode(errors="replace") for x in column.cast(pa.binary()).to_pylist()], pa.string())


def count_tokens(docs: DataFrame, *, model_path: str | None = None, id_col: str = "doc_id", text_col: str = "text", limit: int = LIMIT) -> DataFrame:
    """doc_id, n_bytes, n_tokens and over_limit of every text; the model file is read on the driver."""
    src = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"))
    with open(model_path or default_model(), "rb") as f:
        model = docs.sparkSession.sparkContext.broadcast(f.read())
    schema = f"doc_id {src.schema['doc_id'].dataType.simpleString()}, n_bytes long, n_tokens long, over_limit boolean"
    symbol = np.frombuffer(SPACE.encode(), np.uint8)

    def run(batches):
        counter = transducer(model.value)
        for batch in batches:
            for lo, hi, raw, offsets in tn.pieces(_valid(batch.column(1))):
                size = np.diff(offsets)
                at = np.flatnonzero((raw[:-2] == symbol[0]) & (raw[1:-1] == symbol[1]) & (raw[2:] == symbol[2])) if len(raw) > 2 else np.zeros(0, int)
                text, cuts = raw, offsets
                if len(at):
                    text = raw.copy()
                    text[at] = 32
                    text = np.delete(text, np.concatenate([at + 1, at + 2]))
                    cuts = offsets - 2 * np.searchsorted(at, offsets)
                tokens = counter.count(text, cuts)
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(lo, hi - lo), pa.array(size, pa.int64()), pa.array(tokens), pa.array(tokens > limit)], names=["doc_id", "n_bytes", "n_tokens", "over_limit"])

    return src.mapInArrow(run, schema)
