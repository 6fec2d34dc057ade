"""Token counts by a compiled finite-state transducer.

A merge-based tokenizer with scores is compiled, state by state as texts ask for them, to a deterministic
transducer over characters. A state holds the longest text suffix that can still grow into a vocabulary piece,
and, for each position of that suffix, the last token of the tokenization that ends there. A transition emits the
change of the token count of the text so far (it can be negative, as a later character can join earlier tokens).
What makes this exact: a sequence of tokens is the tokenizer's output if and only if each adjacent pair is, so the
last token of every prefix follows from the last tokens of shorter prefixes.

Texts are cut into chunks where no vocabulary piece spans two characters. There every state goes to the start
state, so a chunk's state map is the constant one with an offset, and the prefix scan over chunk maps is a
cumulative sum. All chunks of a batch run in lockstep, one table lookup a character. A stretch without such a
place stays one chunk.

Transitions sit in an open-addressing table, as most states have one or two. It is bounded (`MAX_TRANSITIONS`);
when it is full it is emptied and built again.
"""

from __future__ import annotations

import struct
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from perturblearn.llm.common import sliced

CHUNK_CHARS = 1024
MAX_TRANSITIONS = 3_000_000
KIND_BITS = 14
SPACE = "▁"


def wire_fields(raw: bytes) -> Iterator[tuple[int, object]]:
    """(field number, value) pairs of a serialized protocol-buffer message."""
    i = 0

    def varint() -> int:
        nonlocal i
        value = shift = 0
        while True:
            byte = raw[i]
            i += 1
            value |= (byte & 127) << shift
            shift += 7
            if byte < 128:
                return value

    while i < len(raw):
        key = varint()
        kind = key & 7
        if kind == 0:
            yield key >> 3, varint()
        elif kind == 2:
            n = varint()
            yield key >> 3, raw[i : i + n]
            i += n
        elif kind == 5:
            yield key >> 3, struct.unpack("<f", raw[i : i + 4])[0]
            i += 4
        elif kind == 1:
            yield key >> 3, struct.unpack("<d", raw[i : i + 8])[0]
            i += 8
        else:
            raise ValueError(f"wire type {kind} is not supported")


class PieceModel:
    """Pieces and scores of a score-merged tokenizer with byte fallback and no normalization."""

    def __init__(self, raw: bytes) -> None:
        self.pieces: dict[str, float] = {}
        trainer: dict[int, object] = {}
        normalizer: dict[int, object] = {}
        for number, value in wire_fields(raw):
            if number == 1:
                piece = dict(wire_fields(value))
                if piece.get(3, 1) in (1, 4, 5):
                    self.pieces[piece[1].decode()] = float(piece.get(2, 0.0))
            elif number == 2:
                trainer = dict(wire_fields(value))
            elif number == 3:
                normalizer = dict(wire_fields(value))
        if trainer.get(3, 1) != 2 or not trainer.get(35, 0):
            raise NotImplementedError("only merge models with byte fallback can be compiled")
        if normalizer.get(2, b"") or normalizer.get(4, 1):
            raise NotImplementedError("only models without normalization can be compiled")
        self.dummy_prefix = bool(normalizer.get(3, 1))
        self.escape = bool(normalizer.get(5, 1))
        self.prefixes = {p[:n] for p in self.pieces for n in range(1, len(p))}
        self.spans = {p[i : i + 2] for p in self.pieces for i in range(len(p) - 1)}
        self.alphabet = {c for p in self.pieces for c in p}

    def prepared(self, text: str) -> str:
        if not text:
            return text
        text = SPACE + text if self.dummy_prefix and self.escape else " " + text if self.dummy_prefix else text
        return text.replace(" ", SPACE) if self.escape else text

    def weight(self, token: str) -> int:
        return 1 if token in self.pieces else len(token.encode())

    def split(self, text: str) -> list[str]:
        """The tokenization by repeated best merge; for the short strings of `joins` and for tests."""
        parts = list(text)
        while len(parts) > 1:
            best, where = None, -1
            for i in range(len(parts) - 1):
                score = self.pieces.get(parts[i] + parts[i + 1])
                if score is not None and (best is None or score > best):
                    best, where = score, i
            if best is None:
                break
            parts[where : where + 2] = [parts[where] + parts[where + 1]]
        return parts


class Transducer:
    """The lazily built table; `count` runs it over many texts at once."""

    FOREIGN = ("\U0010fff0", "\U0010fff1", "\U0010fff2", "\U0010fff3")

    def __init__(self, model: PieceModel) -> None:
        self.model = model
        self.pairs: dict[tuple[str, str], bool] = {}
        self.cls = np.full(0x110000, -1, np.int32)
        self.chars: list[str] = list(self.FOREIGN)
        self.unsafe = np.zeros((64, 64), bool)
        self.flush()

    def flush(self) -> None:
        self.ids: dict[tuple, int] = {}
        self.states: list[tuple] = []
        self.known: dict[int, int] = {}  # (state, kind) to target and emitted count
        self.resize(16)
        self.intern(("", ((None, 0),)))

    def resize(self, bits: int) -> None:
        self.bits = bits
        self.keys = np.full(1 << bits, -1, np.int64)
        self.values = np.zeros(1 << bits, np.int32)
        if self.known:
            self.place(np.fromiter(self.known.keys(), np.int64, len(self.known)), np.fromiter(self.known.values(), np.int32, len(self.known)))

    def slots(self, keys: np.ndarray) -> np.ndarray:
        return ((keys.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(64 - self.bits)).astype(np.int64)

    def place(self, keys: np.ndarray, values: np.ndarray) -> None:
        slot, mask = self.slots(keys), (1 << self.bits) - 1
        while len(keys):
            open_ = self.keys[slot] < 0
            self.keys[slot[open_]] = keys[open_]  # of several for one slot the last stays
            won = self.keys[slot] == keys
            self.values[slot[won]] = values[won]
            keys, values, slot = keys[~won], values[~won], (slot[~won] + 1) & mask

    def lookup(self, keys: np.ndarray) -> np.ndarray:
        """Target and emitted count of each transition; missing ones are built first."""
        slot = self.slots(keys)
        found = self.keys.take(slot)
        values = self.values.take(slot)
        if (rest := np.flatnonzero(found != keys)).size:
            mask, missing = (1 << self.bits) - 1, []
            at, there = slot[rest], found[rest]
            while rest.size:
                if (none := there < 0).any():
                    missing.append(keys[rest[none]])
                    at, rest = at[~none], rest[~none]
                at = (at + 1) & mask
                there = self.keys[at]
                hit = there == keys[rest]
                values[rest[hit]] = self.values[at[hit]]
                at, rest, there = at[~hit], rest[~hit], there[~hit]
            if missing:
                new = np.unique(np.concatenate(missing))
                made = np.fromiter((self.step(k) for k in new.tolist()), np.int32, len(new))
                if len(self.known) * 3 > 1 << self.bits:
                    self.resize(self.bits + 2)
                else:
                    self.place(new, made)
                return self.lookup(keys)
        return values

    def intern(self, state: tuple) -> int:
        found = self.ids.get(state)
        if found is None:
            found = self.ids[state] = len(self.states)
            self.states.append(state)
        return found

    def classes(self, codes: np.ndarray) -> np.ndarray:
        """Class of each code point: its own if a piece has it, else one for its UTF-8 length."""
        got = self.cls[codes]
        if len(missing := np.unique(codes[got < 0])):
            for code in missing.tolist():
                if chr(code) in self.model.alphabet:
                    self.cls[code] = len(self.chars)
                    self.chars.append(chr(code))
                else:
                    self.cls[code] = (code > 0x7F) + (code > 0x7FF) + (code > 0xFFFF)
            n = max(64, 1 << (len(self.chars) - 1).bit_length())
            if n > len(self.unsafe):
                self.unsafe = np.zeros((n, n), bool)
            own = {c: i for i, c in enumerate(self.chars)}
            for a, b in self.model.spans:
                if a in own and b in own:
                    self.unsafe[own[a], own[b]] = True
            got = self.cls[codes]
        return got

    def fits(self, before: str | None, token: str) -> bool:
        if before is None:
            return True
        key = (before, token)
        found = self.pairs.get(key)
        if found is None:
            if len(self.pairs) > 2_000_000:
                self.pairs.clear()
            found = self.pairs[key] = self.model.split(before + token) == [before, token]
        return found

    def step(self, key: int) -> int:
        """Builds one transition."""
        if (done := self.known.get(key)) is not None:
            return done
        state, kind = divmod(key, 1 << KIND_BITS)
        model, char = self.model, self.chars[kind]
        context, history = self.states[state]
        if kind < 4:
            self.known[key] = kind + 1 + 512
            return self.known[key]
        text = context + char
        for start in range(len(text)):
            token = text[start:]
            if (start == len(text) - 1 or token in model.pieces) and self.fits(history[start][0], token):
                break
        count = history[start][1] + model.weight(token)
        keep = next((k for k in range(len(text)) if text[k:] in model.prefixes), len(text))
        if keep == len(text):
            new = ("", ((None, 0),))
        else:
            past = [*history, (token, count)][keep:]
            new = (text[keep:], tuple(self.relevant(b, c - count, text[keep + k :]) for k, (b, c) in enumerate(past)))
        self.known[key] = self.intern(new) << 10 | count + 512
        return self.known[key]

    def relevant(self, before: str | None, count: int, after: str) -> tuple[str | None, int]:
        """What of a position can matter later: nothing if no piece begins with the text after it."""
        if after and after not in self.model.prefixes:
            return None, 0
        if after and before is not None and before[-1] + after[0] not in self.model.spans:
            before = None  # no piece spans this place, so the token before it restricts nothing
        return before, count

    def count(self, texts: list[str]) -> np.ndarray:
        joined = [self.model.prepared(t) for t in texts]
        sizes = np.fromiter(map(len, joined), np.int64, len(joined))
        starts = np.concatenate([[0], np.cumsum(sizes)])
        if not starts[-1]:
            return np.zeros(len(texts), np.int64)
        kinds = self.classes(np.frombuffer("".join(joined).encode("utf-32-le"), np.uint32))
        # A chunk may begin where no piece spans the boundary; a text always begins one.
        free = np.concatenate([[True], ~self.unsafe[kinds[:-1], kinds[1:]]])
        free[starts[:-1][sizes > 0]] = True
        places = np.flatnonzero(free)
        wanted = np.arange(0, len(kinds), CHUNK_CHARS)
        at = np.searchsorted(places, wanted)
        cuts = np.unique(np.concatenate([places[at[at < len(places)]], starts[:-1][sizes > 0]]))
        lengths = np.diff(np.concatenate([cuts, [len(kinds)]]))
        order = np.argsort(-lengths, kind="stable")
        begin, length = cuts[order], lengths[order]
        totals = np.zeros(len(order), np.int64)
        state = np.zeros(len(order), np.int64)
        if len(self.known) > MAX_TRANSITIONS:
            self.flush()
        active, step = len(order), 0
        while active >= 16:
            active = int(np.searchsorted(-length, -step, side="left"))
            if active < 16:
                break
            got = self.lookup((state[:active] << KIND_BITS) + kinds.take(begin[:active] + step))
            totals[:active] += (got & 1023) - 512
            state[:active] = got >> 10
            step += 1
        for lane in range(len(order)):
            if length[lane] <= step:
                break
            now, total = int(state[lane]), 0
            for kind in kinds[begin[lane] + step : begin[lane] + length[lane]].tolist():
                if (got := self.known.get(now << KIND_BITS | kind)) is None:
                    got = int(self.lookup(np.array([now << KIND_BITS | kind]))[0])
                total += (got & 1023) - 512
                now = got >> 10
            totals[lane] += total
        # The scan over chunk maps, each of them constant: running sums, read at the ends of texts.
        by_place = np.zeros(len(cuts) + 1, np.int64)
        by_place[order + 1] = totals
        running = np.cumsum(by_place)
        chunk = np.searchsorted(cuts, starts)
        return running[chunk[1:]] - running[chunk[:-1]]


@lru_cache(maxsize=2)
def transducer(path: str) -> Transducer:
    with open(path, "rb") as file:
        return Transducer(PieceModel(file.read()))


def count_tokens(docs: DataFrame, path: str, text: str = "text") -> DataFrame:
    """All columns of `docs` but the text, with n_bytes and n_tokens (long).

    Null and empty texts have 0 bytes and 0 tokens. Texts of any length are counted whole; the memory of a worker is
    bounded by the longest text plus the table. Repeated rows are counted each. An empty table gives an empty one.
    Columns of `docs` named n_bytes or n_tokens are replaced. `path`: the vocabulary file, on every machine.
    """
    keep = [c for c in docs.columns if c not in (text, "n_bytes", "n_tokens")]
    source = docs.select(*[F.col(f"`{c}`") for c in keep], F.col(f"`{text}`").alias("__text"))
    schema = ", ".join([*(f"`{f.name}` {f.dataType.simpleString()}" for f in source.schema if f.name != "__text"), "n_bytes bigint, n_tokens bigint"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        machine = transducer(path)
        for part, _, at in sliced(batches, "__text"):
            counts = machine.count([t or "" for t in part.column("__text").to_pylist()])
            cols = [part.column(c) for c in keep]
            yield pa.RecordBatch.from_arrays([*cols, pa.array(np.diff(at)), pa.array(counts)], names=[*keep, "n_bytes", "n_tokens"])

    return source.mapInArrow(run, schema)
