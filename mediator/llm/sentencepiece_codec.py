"""SentencePiece encoding and decoding by a streaming Viterbi search.

The lattice of pieces is searched left to right. An automaton of the pieces says how far back a piece can still start: its
depth, the longest piece at most. Only the boundaries within that window survive, each with the backpointer of its best
path. As soon as all surviving paths meet in one boundary, the ids before it are committed and leave the window: at depth 1 or
0 that is the boundary before the front, else the paths are walked back, each time the window has grown by the longest piece.

Unigram models score a path by the sum of its pieces' scores. For BPE models a step between two pieces is allowed
exactly if merging their joined text gives these two pieces again, which leaves one path to each boundary: that of the
merge order. So ids equal those of the model's own library in both kinds (runs of spaces, whose pieces share one score, too; tested).

What is committed between two boundaries where all paths meet depends on the characters between them alone. In models whose
pieces hold the mark of a space only at their start, the start of each word is such a boundary, so spans between them are remembered.

Null and empty texts have no ids. U+2581 in a text is the model's mark for a space and decodes as one; nothing else changes.
Time and memory grow in proportion to a text's length, whatever it holds. Rows of one id stay rows of their own, an empty table
gives none, and extra columns are left out: encode() gives the columns it names.
"""

from __future__ import annotations

import hashlib
import os
from array import array

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame

from .common import chunks, table

MODEL = os.environ.get("MEDIATOR_PIECES", "/opt/tokenizers/piece_bpe_32k.model")
SPACE = "▁"
UNIGRAM, BPE = 1, 2
CHUNK = regex.compile(f"{SPACE}*[^{SPACE}]+|{SPACE}+")
UNKNOWN = -1


def _fields(data: bytes):
    """(number, value) of a protocol-buffer message."""
    at = 0

    def varint() -> int:
        nonlocal at
        value = shift = 0
        while True:
            byte = data[at]
            at += 1
            value |= (byte & 127) << shift
            shift += 7
            if byte < 128:
                return value

    while at < len(data):
        key = varint()
        kind = key & 7
        if kind == 0:
            yield key >> 3, varint()
        else:
            size = {1: 8, 5: 4}.get(kind) or varint()
            yield key >> 3, data[at : at + size]
            at += size


class Pieces:
    """Pieces, scores and settings of a model file, read from its bytes."""

    def __init__(self, model: bytes):
        self.text: list[str] = []
        self.score: list[float] = []
        self.kind: list[int] = []
        self.model_kind, self.dummy_prefix, self.squeeze, self.byte_fallback, normalizer = UNIGRAM, True, True, False, "identity"
        for number, value in _fields(model):
            if number == 1:
                piece = dict(_fields(value))
                self.text.append(piece.get(1, b"").decode())
                self.score.append(float(np.frombuffer(piece[2], dtype="<f4")[0]) if 2 in piece else 0.0)
                self.kind.append(piece.get(3, 1))
            elif number == 2:
                trainer = dict(_fields(value))
                self.model_kind, self.byte_fallback = trainer.get(3, UNIGRAM), bool(trainer.get(35, 0))
            elif number == 3:
                rules = dict(_fields(value))
                normalizer = rules.get(1, b"identity").decode()
                self.dummy_prefix, self.squeeze = bool(rules.get(3, 1)), bool(rules.get(4, 1))
        if normalizer != "identity" or self.squeeze:
            raise ValueError("only models with the identity normaliser are supported")
        self.ids = {t: i for i, (t, k) in enumerate(zip(self.text, self.kind, strict=True)) if k in (1, 4)}
        self.unknown = self.kind.index(2)
        self.byte_ids = {int(t[3:5], 16): i for i, (t, k) in enumerate(zip(self.text, self.kind, strict=True)) if k == 6}
        self.longest = max(map(len, self.ids))
        self.raw = [bytes([int(t[3:5], 16)]) if k == 6 else b"" if k == 3 else t.replace(SPACE, " ").encode() for t, k in zip(self.text, self.kind, strict=True)]
        self.raw[self.unknown] = " ⁇ ".encode()
        self.floor = min(self.score[i] for i in self.ids.values()) - 10
        self.split = not any(SPACE in t.lstrip(SPACE) for t in self.ids)  # no piece goes over the start of a word


class Codec:
    #: Spans in each of two generations, and pairs of pieces, that a worker remembers: some 100 MB in all.
    KEPT, PAIRS = 200_000, 500_000

    def __init__(self, model: bytes):
        self.pieces = Pieces(model)
        self.bpe = self.pieces.model_kind == BPE
        self.young: dict[str, bytes] = {}
        self.old: dict[str, bytes] = {}
        self.pairs: dict[int, bool] = {}
        self.heads = {t[:k] for t in self.pieces.ids for k in range(1, len(t) + 1)}
        self.length = [*map(len, self.pieces.text), 1]  # the last one, at UNKNOWN, is that of a character without a piece
        self.bits = len(self.pieces.text).bit_length()
        self.commits = 0  # made before the end of a stream
        self.names, self.states, self.next = [""], {"": 0}, [{}]

    def merged(self, text: str) -> list[str]:
        """Symbols after all merges, best score first and leftmost among equals."""
        ids, score = self.pieces.ids, self.pieces.score
        parts = list(text)
        while len(parts) > 1:
            best, at = None, -1
            for i in range(len(parts) - 1):
                t = ids.get(parts[i] + parts[i + 1])
                if t is not None and (best is None or score[t] > best):
                    best, at = score[t], i
            if at < 0:
                break
            parts[at : at + 2] = [parts[at] + parts[at + 1]]
        return parts

    def follows(self, a: int, b: int) -> bool:
        if len(self.pairs) >= self.PAIRS:
            self.pairs.clear()
        x, y = self.pieces.text[a], self.pieces.text[b]
        known = self.pairs[a << self.bits | b] = self.merged(x + y) == [x, y]
        return known

    def _step(self, state: int, c: str) -> tuple[int, tuple, int]:
        """The automaton of all pieces, made as it is walked: the next state, the pieces that end here, longest first, with their lengths, and the depth."""
        text = self.names[state] + c
        while text and text not in self.heads:
            text = text[1:]
        new = self.states.get(text)
        if new is None:
            new = self.states[text] = len(self.names)
            self.names.append(text)
            self.next.append({})
        ids = self.pieces.ids
        found = self.next[state][c] = new, tuple((ids[text[k:]], len(text) - k) for k in range(len(text)) if text[k:] in ids), len(text)
        return found

    def search(self, text: str, out: array) -> None:
        """Search a text from left to right, appending ids to out as they are committed."""
        (self._merge_order if self.bpe else self._best_sum)(text, out)

    def _merge_order(self, text: str, out: array) -> None:
        step, pairs, length, bits, longest = self.next, self.pairs, self.length, self.bits, self.pieces.longest
        last = [UNKNOWN]  # the piece that ends at each boundary of the window; boundary 0, at base in the text, is final
        state = n = base = 0
        look = 2 * longest  # the window's length at which paths are walked back
        for c in text:
            found = step[state].get(c)
            state, ends, depth = found if found is not None else self._step(state, c)
            if depth <= 1 and n:
                self._commit(text, base, last, n, None, out)
                base, last, n, look = base + n, [last[n]], 0, 2 * longest
            n += 1
            t = UNKNOWN
            for piece, k in ends:
                a = last[n - k]
                ok = True if a < 0 else pairs.get(a << bits | piece)
                if ok or (ok is None and self.follows(a, piece)):
                    t = piece
                    break
            last.append(t)
            if n >= look:
                to = self._meeting(range(n - depth, n + 1), last, None)
                if to:
                    self._commit(text, base, last, to, None, out)
                    base, n = base + to, n - to
                    del last[:to]
                look = max(2 * longest, n + longest)
        self._commit(text, base, last, n, None, out, at_end=True)

    def _best_sum(self, text: str, out: array) -> None:
        step, scores, longest, floor = self.next, self.pieces.score, self.pieces.longest, self.pieces.floor
        last, size, best = [UNKNOWN], [0], [0.0]
        state = n = base = 0
        look = 2 * longest
        for c in text:
            found = step[state].get(c)
            state, ends, depth = found if found is not None else self._step(state, c)
            if depth <= 1 and n:
                self._commit(text, base, last, n, size, out)
                base, last, size, best, n, look = base + n, [last[n]], [0], [best[n]], 0, 2 * longest
            n += 1
            t, length, top = UNKNOWN, 1, best[n - 1] + floor
            for piece, k in ends:
                if (value := best[n - k] + scores[piece]) > top:
                    t, length, top = piece, k, value
            last.append(t)
            size.append(length)
            best.append(top)
            if n >= look:
                to = self._meeting(range(n - depth, n + 1), last, size)
                if to:
                    self._commit(text, base, last, to, size, out)
                    base, n = base + to, n - to
                    del last[:to], size[:to], best[:to]
                look = max(2 * longest, n + longest)
        self._commit(text, base, last, n, size, out, at_end=True)

    def _meeting(self, boundaries, last: list, size: list | None) -> int:
        """The boundary in which the paths of all these meet, 0 if there is none behind boundary 0."""
        live, length = set(boundaries), self.length
        while len(live) > 1:
            high = max(live)
            live.remove(high)
            live.add(high - (length[last[high]] if size is None else size[high]))
        return live.pop()

    def _commit(self, text: str, base: int, last: list, to: int, size: list | None, out: array, at_end: bool = False) -> None:
        """The ids of the path to boundary to."""
        path, length = [], self.length
        while to:
            t = last[to]
            path.append(t)
            to -= length[t] if size is None else size[to]
        path.reverse()
        if UNKNOWN not in path:
            out.extend(path)
        else:
            at = base
            for t in path:
                if t >= 0:
                    out.append(t)
                elif self.pieces.byte_fallback:
                    out.extend(self.pieces.byte_ids[b] for b in text[at].encode())
                else:
                    out.append(self.pieces.unknown)
                at += length[t]
        if not at_end:
            self.commits += 1

    def span(self, text: str) -> bytes:
        out = array("i")
        self.search(text, out)
        return out.tobytes()

    def encode(self, text: str | None) -> bytes:
        """Ids as packed 32-bit integers."""
        if not text:
            return b""
        if self.pieces.split and self.pieces.dummy_prefix and "  " not in text and text[0] != " " and text[-1] != " " and SPACE not in text:
            return self._words(text.split(" "))
        whole = (SPACE if self.pieces.dummy_prefix else "") + text.replace(" ", SPACE)
        if not self.pieces.split:
            return self.span(whole)
        young, old, out = self.young, self.old, []
        for word in CHUNK.findall(whole):
            packed = young.get(word)
            if packed is None:
                packed = old.get(word)
                if packed is None:
                    packed = self.span(word)
                if len(word) <= 64:
                    young[word] = packed
                    if len(young) >= self.KEPT:
                        self.old = old = young
                        self.young = young = {}
            out.append(packed)
        return b"".join(out)

    def _words(self, words: list[str]) -> bytes:
        """Words with one space before each, kept without it."""
        out = list(map(self.young.get, words))
        for i, packed in enumerate(out):
            if packed is None:
                word = words[i]
                packed = self.young.get(word) or self.old.get(word) or self.span(SPACE + word)
                out[i] = packed
                if len(word) <= 64:
                    self.young[word] = packed
        if len(self.young) >= self.KEPT:
            self.old, self.young = self.young, {}
        return b"".join(out)

    def decode(self, ids) -> str:
        data = b"".join(map(self.pieces.raw.__getitem__, ids))
        return (data[1:] if self.pieces.dummy_prefix and data[:1] == b" " else data).decode(errors="replace")


_CODECS: dict[str, Codec] = {}


def codec(model: bytes) -> Codec:
    """One for each worker process and model."""
    key = hashlib.sha256(model).hexdigest()
    if key not in _CODECS:
        _CODECS[key] = Codec(model)
    return _CODECS[key]


def model_bytes(path: str = MODEL) -> bytes:
    """Read on the driver; executors get the bytes (half a megabyte in the public model) with the task."""
    with open(path, "rb") as f:
        return f.read()


def encode(docs: DataFrame, path: str = MODEL, with_ids: bool = True) -> DataFrame:
    """doc_id, n_ids, n_bytes (pieces that stand for one byte), ids_sha256 (of little-endian 32-bit ids), round_trip (decoding gives the text), and ids on demand."""
    model = docs.sparkSession.sparkContext.broadcast(model_bytes(path))

    def run(batches):
        own = codec(model.value)
        is_byte = np.array([k == 6 for k in own.pieces.kind])
        for batch in chunks(batches, 1):
            packed, counts, low, digests, same = [], [], [], [], []
            for text in batch.column(1).to_pylist():
                ids = own.encode(text)
                numbers = np.frombuffer(ids, dtype="<i4")
                packed.append(numbers)
                counts.append(len(numbers))
                low.append(int(is_byte[numbers].sum()))
                digests.append(hashlib.sha256(ids).hexdigest())
                same.append(own.decode(numbers.tolist()) == (text or "").replace(SPACE, " "))
            columns = [batch.column(0), pa.array(counts, pa.int64()), pa.array(low, pa.int64()), pa.array(digests), pa.array(same)]
            if with_ids:
                offsets = pa.array(np.concatenate([[0], np.cumsum(counts)]), pa.int32())
                columns.append(pa.ListArray.from_arrays(offsets, pa.array(np.concatenate(packed), pa.int32())))
            yield pa.RecordBatch.from_arrays(columns, names=["doc_id", "n_ids", "n_bytes", "ids_sha256", "round_trip", "ids"][: len(columns)])

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, n_ids long, n_bytes long, ids_sha256 string, round_trip boolean" + ", ids array<int>" * with_ids)


def decode(encoded: DataFrame, path: str = MODEL) -> DataFrame:
    """doc_id and text of rows with doc_id and ids."""
    model = encoded.sparkSession.sparkContext.broadcast(model_bytes(path))

    def run(batches):
        own = codec(model.value)
        for batch in batches:
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([own.decode(x or []) for x in batch.column(1).to_pylist()], pa.string())], names=["doc_id", "text"])

    return encoded.select("doc_id", "ids").mapInArrow(run, "doc_id long, text string")


def op1_sentencepiece(spark, sf_dir: str) -> DataFrame:
    return encode(table(spark, sf_dir, "documents"), with_ids=False)


def stage(spark, docs: DataFrame, sf_dir: str) -> DataFrame:
    return encode(docs)
