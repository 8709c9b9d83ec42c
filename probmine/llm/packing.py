"""Sum-of-squares online packing of tokenised documents into fixed windows.

An array counts the partially filled windows at each fill level. A document's rest (its length modulo
the window) goes to the level at which the sum of squared counts grows least; ties go to the fullest.
Whole windows of a long document are sequences of their own. At most MOST_OPEN windows are open: from there
on levels wrap around, so that a rest may fill a window and go on in a new one, which the same sum decides.

At the end of a partition the open windows, at most MOST_OPEN, fill each other, the fullest first and from the end of
the emptiest, until one is left, which is cut into powers of two; so no sequence needs padding. `recut`
marks what moved there.

Every partition packs its own documents in one pass; texts don't move. Sequence ids hold the
partition's number in their upper bits, so they are unique; a retried task gives the same rows.

Defined results: a null or empty text has one id, the closing one; equal rows are packed one by one; a very
long text is whole windows and a rest; other columns are ignored; an empty table gives no pieces.
"""

from __future__ import annotations

import re
import struct
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

WINDOW = 4096
CLOSING_ID = 2
#: Windows that a partition holds open.
MOST_OPEN = 32
#: Words remembered by a worker; beyond it the memory starts anew.
REMEMBERED = 400_000

#: Texts of these characters split alike here and in the tokenizer's own normalizer and splitter; others go to it whole.
_PLAIN = re.compile(r"[\t-\r\x20-\x7e¡-±´-¸º»¿-įĲ-ž–-„…€]*")
_PIECES = re.compile(r"'s|'t|'re|'ve|'m|'ll|'d|[^\W\d_]+|\d|(?:[^\s\w]|_)+")
_SPECIAL = "<|"


def tokenizer_path(name: str = "word_bpe_49k.json") -> str:
    from probmine import _tokenizer_assets

    return _tokenizer_assets.path(name)


def _byte_letters() -> dict[int, str]:
    """The letter that a byte-level vocabulary writes for each byte: printable Latin-1 for itself, the others from U+0100 on."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in plain]
    return {b: chr(b) for b in plain} | {b: chr(256 + i) for i, b in enumerate(rest)}


class _Pieces(dict):
    """Ids of a piece of a word, from the tokenizer's model."""

    def __init__(self, model):
        self._model, self._letter = model, _byte_letters().__getitem__

    def __missing__(self, piece: str) -> bytes:
        ids = [t.id for t in self._model.tokenize("".join(map(self._letter, piece.encode())))]
        self[piece] = raw = struct.pack(f"<{len(ids)}I", *ids)
        return raw


class _Words(dict):
    """Ids of a word, by its pieces."""

    def __init__(self, pieces: _Pieces):
        self._pieces = pieces

    def __missing__(self, word: str) -> bytes:
        self[word] = raw = b"".join(map(self._pieces.__getitem__, _PIECES.findall(word)))
        return raw


class WordTokenizer:
    """Ids of texts as little-endian 32-bit bytes, by way of remembered words."""

    def __init__(self, path: str):
        import os

        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        self._whole = Tokenizer.from_file(path)
        self._pieces = _Pieces(self._whole.model)
        self._words = _Words(self._pieces)

    def encode(self, texts: list[str]) -> list[bytes]:
        if len(self._words) > REMEMBERED:
            self._words.clear()
            self._pieces.clear()
        out: list[bytes] = []
        for text in texts:
            if _SPECIAL in text or not _PLAIN.fullmatch(text):
                out.append(np.array(self._whole.encode(text, add_special_tokens=False).ids, "<u4").tobytes())
            else:
                out.append(b"".join(map(self._words.__getitem__, text.lower().split())))
        return out


_tokenizers: dict[str, WordTokenizer] = {}


def _tokenizer(path: str) -> WordTokenizer:
    if path not in _tokenizers:
        _tokenizers[path] = WordTokenizer(path)
    return _tokenizers[path]


class Levels:
    """Open windows by fill level."""

    def __init__(self, window: int, most_open: int = MOST_OPEN):
        self.window, self.most_open, self.n = window, most_open, 0
        self.counts = [0] * (window + 1)
        self.open: dict[int, list[int]] = {}

    def place(self, size: int) -> tuple[int | None, int]:
        """The window (None: a new one) and the level that a rest of `size` goes to; level + size may pass the window."""
        counts, window, full = self.counts, self.window, self.n >= self.most_open
        best = None if full else (2 * counts[size] + 1, 0)
        for level in self.open:
            upto = level + size
            if upto > window:
                if not full:
                    continue
                upto -= window
            # how the sum of squares changes: one window leaves its level, and comes to another unless it is full
            change = (1 - 2 * counts[level] + (2 * counts[upto] + 1 if upto < window else 0), -level)
            if best is None or change < best:
                best = change
        level = -best[1]
        return (self.open[level].pop() if level else None), level

    def moved(self, window: int, level: int, upto: int) -> None:
        """A window's fill goes from level to upto; 0 and the whole window aren't open."""
        if 0 < level < self.window:
            self.counts[level] -= 1
            self.n -= 1
            if not self.open[level]:
                del self.open[level]
        if 0 < upto < self.window:
            self.counts[upto] += 1
            self.n += 1
            self.open.setdefault(upto, []).append(window)


class Packer:
    """Packs documents in their order; yields pieces (doc_id, start, ids, doc_tokens, sequence, offset, recut)."""

    def __init__(self, window: int, first_sequence: int, most_open: int = MOST_OPEN):
        self.window, self.next = window, first_sequence
        self.levels = Levels(window, most_open)
        self.held: dict[int, list[tuple]] = {}

    def _sequence(self) -> int:
        self.next += 1
        return self.next - 1

    def add(self, doc_id, ids: bytes) -> Iterator[tuple]:
        n = len(ids) // 4
        rest = n % self.window
        for start in range(0, n - rest, self.window):
            yield doc_id, start, ids[4 * start : 4 * (start + self.window)], n, self._sequence(), 0, False
        if not rest:
            return
        window, level = self.levels.place(rest)
        start = n - rest
        while start < n:
            if window is None:
                window, level = self._sequence(), 0
                self.held[window] = []
            take = min(n - start, self.window - level)
            self.levels.moved(window, level, level + take)
            self.held[window].append((doc_id, start, ids[4 * start : 4 * (start + take)], n, window, level, False))
            if level + take == self.window:
                yield from self.held.pop(window)
            start, window = start + take, None

    def finish(self) -> Iterator[tuple]:
        fill = lambda pieces: sum(len(p[2]) // 4 for p in pieces)
        open_ = sorted(self.held.items(), key=lambda w: (-fill(w[1]), w[0]))
        while len(open_) > 1:
            target, pieces = open_.pop(0)
            level = fill(pieces)
            while level < self.window and open_:
                _, giver = open_[-1]
                doc_id, start, ids, n, window, offset, _ = giver.pop()
                stay = max(0, len(ids) // 4 - (self.window - level))
                if stay:
                    giver.append((doc_id, start, ids[: 4 * stay], n, window, offset, False))
                pieces.append((doc_id, start + stay, ids[4 * stay :], n, target, level, True))
                level += len(ids) // 4 - stay
                if not giver:
                    open_.pop()
            if level == self.window:
                yield from pieces
            else:
                open_.append((target, pieces))
        for _, pieces in open_:
            left, room, sequence, offset = fill(pieces), 0, -1, 0
            for doc_id, start, ids, n, *_ in pieces:
                while ids:
                    if not room:
                        room = 1 << (left.bit_length() - 1)
                        sequence, offset = self._sequence(), 0
                    take = min(room, len(ids) // 4)
                    yield doc_id, start, ids[: 4 * take], n, sequence, offset, True
                    ids, start = ids[4 * take :], start + take
                    room, offset, left = room - take, offset + take, left - take
        self.held.clear()


def packed(docs: DataFrame, window: int = WINDOW, path: str | None = None, with_ids: bool = False) -> DataFrame:
    """One row per piece; with_ids adds the ids themselves instead of the mark `recut`."""
    path = path or tokenizer_path()
    closing = np.array([CLOSING_ID], "<u4").tobytes()
    names = ["doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset"]

    def emit(pieces: list[tuple]) -> pa.RecordBatch:
        ids = [p[2] for p in pieces]
        lengths = np.fromiter((len(x) // 4 for x in ids), np.int64, len(ids))
        crcs = np.fromiter(map(zlib.crc32, ids), np.int64, len(ids))
        column = lambda k: pa.array([p[k] for p in pieces], pa.int64())
        columns = [column(0), column(1), pa.array(lengths), pa.array(crcs), column(3), column(4), column(5)]
        if with_ids:
            bounds = np.concatenate([[0], np.cumsum(lengths)]).astype(np.int32)
            columns.append(pa.ListArray.from_arrays(pa.array(bounds), pa.array(np.frombuffer(b"".join(ids), "<i4"))))
        else:
            columns.append(pa.array([p[6] for p in pieces], pa.bool_()))
        return pa.RecordBatch.from_arrays(columns, names=names + ["ids" if with_ids else "recut"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        packer = Packer(window, TaskContext.get().partitionId() << 40)
        tokenizer = _tokenizer(path)
        for batch in batches:
            for low in range(0, batch.num_rows, 256):
                part = batch.slice(low, 256)
                ids = tokenizer.encode([t or "" for t in part.column(1).to_pylist()])
                done = [p for doc_id, raw in zip(part.column(0).to_pylist(), ids) for p in packer.add(doc_id, raw + closing)]
                if done:
                    yield emit(done)
        rest = list(packer.finish())
        if rest:
            yield emit(rest)

    schema = ", ".join(f"{x} long" for x in names) + (", ids array<int>" if with_ids else ", recut boolean")
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(run, schema)
