"""SentencePiece encoding by streaming Viterbi, and decoding.

The best segmentation maximises the sum of the scores in the vocabulary file. Text is consumed
from left to right; only positions within the longest piece stay open. Whenever the back pointers
of all open positions run through one boundary, the ids before it are final and leave the window.
Between characters that no piece spans, every path meets and the window is empty, so what the
search commits from one such place to the next depends on the characters between alone: the ids
of a segment are remembered (a bounded memory), which saves time and changes no result.

A space is the piece character U+2581, one of which is put before a text; characters in no piece,
and U+2581 itself, become byte pieces, so decoding gives back every text exactly. Of equal scores
the longer last piece wins.

Defined results: null gives null ids and decodes to null; an empty text has no ids; a text of any
length is encoded whole, in memory bounded by its longest segment without an agreed boundary.
Repeated rows are encoded each; extra columns are dropped.
"""

from __future__ import annotations

import hashlib
import math
import re
from array import array

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from copartite.llm import words as W

SPACE = "\u2581"
UNKNOWN_PENALTY = 10.0
REMEMBERED = 120_000
#: A cell of the search at a boundary, and one that no path has reached.
START, CLOSED = (0.0, 0, -1), (-math.inf, 0, -1)


class Vocabulary:
    """Pieces, scores and byte ids of a SentencePiece file; bounded by the file, so broadcast."""

    def __init__(self, pieces: dict[str, tuple[int, float]], bytes_: list[int], decode: list[bytes]):
        self.pieces, self.bytes, self.decode = pieces, bytes_, decode
        self.longest = max(map(len, pieces), default=1)
        self.unknown = min((s for _, s in pieces.values()), default=0.0) - UNKNOWN_PENALTY
        #: Children by character; the piece's score and id under 0.
        self.trie: dict = {}
        for p, (i, value) in pieces.items():
            node = self.trie
            for c in p:
                node = node.setdefault(c, {})
            node[0] = (value, i)
        many = [p for p in pieces if len(p) > 1]
        joined = {c for p in many for c in p} - {SPACE}
        spans = any(SPACE in p.lstrip(SPACE) for p in many)
        own = "[" + "".join(map(re.escape, sorted(joined))) + "]" if joined else "(?!)"
        #: Segments: no piece crosses from one to the next.
        self.segments = None if spans else re.compile(f"{SPACE}*{own}+|{SPACE}+|[^{SPACE}]", re.S)

    @classmethod
    def load(cls, model: str) -> Vocabulary:
        import sentencepiece

        m = sentencepiece.SentencePieceProcessor(model_file=model)
        pieces, bytes_, decode = {}, [0] * 256, []
        for i in range(m.get_piece_size()):
            p = m.id_to_piece(i)
            decode.append(p.replace(SPACE, " ").encode())
            if m.is_byte(i):
                bytes_[int(p[3:-1], 16)] = i
                decode[-1] = bytes([int(p[3:-1], 16)])
            elif m.is_control(i) or m.is_unknown(i) or m.is_unused(i):
                decode[-1] = b""
            else:
                pieces[p] = (i, m.get_score(i))
        return cls(pieces, bytes_, decode)

    def stream(self, chunks):
        """Ids of a text that comes in chunks, committed as soon as all open paths agree."""
        lattice = Lattice(self)
        for chunk in chunks:
            yield from lattice.feed(chunk)
        yield from lattice.feed("", final=True)


class Lattice:
    """The open window of a streaming Viterbi search.

    Positions from the last agreed boundary on have their best score, the place it comes from and
    the piece between. A position is expanded once the longest piece fits behind it, or the text has
    ended. Where no piece reaches beyond the position after it, or else each time that the window
    has grown by the longest piece, the paths of all open positions are followed back to where they
    meet; what lies before is committed and forgotten.
    """

    def __init__(self, vocabulary: Vocabulary):
        self.v = vocabulary
        self.text, self.base, self.at = "", 0, 0  # characters, the boundary, the next position to expand
        self.cells = [START]  # by position from the boundary on: score, where from, id of the piece (-1: the bytes of a character)
        self.commits, self.widest = 0, 0

    def _path(self, to: int) -> list[int]:
        """Ids from the boundary to a position."""
        out: list[int] = []
        cells = self.cells
        if to > self.widest:
            self.widest = to
        self.commits += 1
        while to:
            _, source, i = cells[to]
            if i >= 0:
                out.append(i)
            else:
                out += [self.v.bytes[b] for b in reversed(self.text[self.base + to - 1].encode())]
            to = source
        out.reverse()
        return out

    def _meeting(self, least: int) -> int:
        """The last position on the paths of all open positions, which are `least` and beyond."""
        open_ = {p for p in range(least, len(self.cells)) if self.cells[p] is not CLOSED}
        while len(open_) > 1:
            p = max(open_)
            open_.discard(p)
            open_.add(self.cells[p][1])
        return open_.pop()

    def feed(self, text: str, final: bool = False) -> list[int]:
        """The ids that are final once this text has come."""
        v, base = self.v, self.base
        every = self.text = self.text[base:] + text
        at, base = self.at - base, 0
        trie, unknown, longest, size = v.trie, v.unknown, v.longest, len(every)
        end = size if final else size - longest
        cells, out = self.cells, []
        while at < end:
            s = at - base
            here, e = cells[s][0], at + 1
            node = trie.get(every[at])
            if node is None or 0 not in node:  # no piece of this one character
                if len(cells) == s + 1:
                    cells.append((here + unknown, s, -1))
                elif here + unknown > cells[s + 1][0]:
                    cells[s + 1] = here + unknown, s, -1
            while node is not None:
                if 0 in node:
                    value, i = node[0]
                    value += here
                    p = e - base
                    if p < len(cells):
                        if value > cells[p][0]:
                            cells[p] = value, s, i
                    else:
                        while len(cells) < p:
                            cells.append(CLOSED)
                        cells.append((value, s, i))
                if e == size:
                    break
                node = node.get(every[e])
                e += 1
            at += 1
            s += 1
            if len(cells) == s + 1:
                self.base = base
                out += self._path(s)
                base = at
                cells = self.cells = [START]
            elif s % longest == 0:
                self.base = base
                m = self._meeting(s)
                if m:
                    out += self._path(m)
                    base += m
                    cells = self.cells = [c if c is CLOSED else (c[0], max(0, c[1] - m), c[2]) for c in cells[m:]]
        self.at, self.base = at, base
        return out


class Coder:
    """Encodes and decodes texts with a bounded memory of solved segments."""

    def __init__(self, vocabulary: Vocabulary):
        self.v = vocabulary

        class Memory(dict):
            """Ids of segments; what is not remembered goes through the search, whose window is empty between segments."""

            lattice = Lattice(vocabulary)

            def __missing__(self, segment):
                ids = array("i", self.lattice.feed(segment, final=True)).tobytes()
                if len(self) < REMEMBERED and len(segment) <= 64:
                    self[segment] = ids
                return ids

        self.memory = Memory()
        self.literal = np.array([vocabulary.bytes[b] for b in SPACE.encode()], np.int32).tobytes()

    def encode(self, text: str | None) -> np.ndarray | None:
        if text is None:
            return None
        parts = text.split(SPACE)  # literal ones become bytes
        out = []
        for k, part in enumerate(parts):
            if k:
                out.append(self.literal)
            part = part.replace(" ", SPACE)
            if k == 0 and text:
                part = SPACE + part
            if self.v.segments is None:
                out.append(array("i", Lattice(self.v).feed(part, final=True)).tobytes())
            else:
                out += map(self.memory.__getitem__, self.v.segments.findall(part))
        return np.frombuffer(b"".join(out), np.int32)

    def decode(self, ids) -> str | None:
        if ids is None:
            return None
        raw = b"".join(map(self.v.decode.__getitem__, ids.tolist() if hasattr(ids, "tolist") else ids))
        return raw.decode("utf-8", "replace")[1:]


def _lists(arrays: list) -> pa.Array:
    offsets = np.cumsum([0, *(0 if a is None else len(a) for a in arrays)])
    flat = np.concatenate([np.zeros(0, np.int32), *(a for a in arrays if a is not None)])
    mask = pa.array([a is None for a in arrays], pa.bool_())
    return pa.ListArray.from_arrays(pa.array(offsets, pa.int32()), pa.array(flat, pa.int32()), mask=mask)


def encode(docs: DataFrame, model: str, key: str = "doc_id", text: str = "text") -> DataFrame:
    """key, ids (array<int>)."""
    vocabulary = docs.sparkSession.sparkContext.broadcast(Vocabulary.load(model))

    def run(batches):
        coder = Coder(vocabulary.value)
        for batch in batches:
            for i, j in W.slices(batch.column(1)):
                ids = [coder.encode(t) for t in batch.column(1).slice(i, j - i).to_pylist()]
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(i, j - i), _lists(ids)], ["key", "ids"])

    kind = docs.schema[key].dataType.simpleString()
    return docs.select(F.col(key).alias("key"), F.col(text).alias("text")).mapInArrow(run, f"key {kind}, ids array<int>").withColumnRenamed("key", key)


def decode(encoded: DataFrame, model: str, key: str = "doc_id", ids: str = "ids") -> DataFrame:
    """key, text."""
    vocabulary = encoded.sparkSession.sparkContext.broadcast(Vocabulary.load(model))

    def run(batches):
        coder = Coder(vocabulary.value)
        for batch in batches:
            for i in range(0, batch.num_rows, 500):
                part = batch.slice(i, 500)
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array([coder.decode(x) for x in part.column(1).to_pylist()], pa.string())], ["key", "text"])

    kind = encoded.schema[key].dataType.simpleString()
    return encoded.select(F.col(key).alias("key"), F.col(ids).alias("ids")).mapInArrow(run, f"key {kind}, text string").withColumnRenamed("key", key)


def encode_checked(docs: DataFrame, model: str, key: str = "doc_id", text: str = "text") -> DataFrame:
    """key, n_tokens, ids, decoded_sha256 (of the text decoded from ids), round_trip; in one pass."""
    vocabulary = docs.sparkSession.sparkContext.broadcast(Vocabulary.load(model))

    def run(batches):
        coder = Coder(vocabulary.value)
        for batch in batches:
            for i, j in W.slices(batch.column(1), 1 << 21):
                texts = batch.column(1).slice(i, j - i).to_pylist()
                ids = [coder.encode(t) for t in texts]
                back = [coder.decode(x) for x in ids]
                yield pa.RecordBatch.from_arrays(
                    [
                        batch.column(0).slice(i, j - i),
                        pa.array([0 if x is None else len(x) for x in ids], pa.int64()),
                        _lists(ids),
                        pa.array([None if t is None else hashlib.sha256(t.encode()).hexdigest() for t in back], pa.string()),
                        pa.array([a == b for a, b in zip(texts, back, strict=True)], pa.bool_()),
                    ],
                    ["key", "n_tokens", "ids", "decoded_sha256", "round_trip"],
                )
        del coder
        W.tidy()

    kind = docs.schema[key].dataType.simpleString()
    return docs.select(F.col(key).alias("key"), F.col(text).alias("text")).mapInArrow(run, f"key {kind}, n_tokens long, ids array<int>, decoded_sha256 string, round_trip boolean").withColumnRenamed("key", key)
