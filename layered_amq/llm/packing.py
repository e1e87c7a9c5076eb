"""Packing: vector bin packing of tokenised examples with the dot-product heuristic.

A sequence has room for so many tokens, segments and loss-bearing tokens at once. One sequence
is open at a time; of the waiting pieces that fit, the one whose demand (as shares of the
capacities) has the largest dot product with the room left goes in. Where none fits, and cuts
are allowed, the largest piece is cut to fill the room. Each task packs the rows it reads, so
nothing is shuffled; its last open sequence is cut into powers of two, which need no padding.

Defined results: null or empty text is the end id alone; repeated rows are packed each for
itself; an empty table gives an empty result; texts of any length are cut over sequences.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator
from functools import lru_cache
from pathlib import Path

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame

from .common import keyed_text, parts

TOKENS, SEGMENTS = 2048, 64
WINDOW = 512
MIN_PIECE = 8
END = 1


class VectorPacker:
    """Streams (key, ids, loss) examples into sequences.

    add() and finish() yield (key, start, ids, doc_tokens, sequence, offset). loss is the number
    of loss-bearing tokens, spread evenly over an example when it is cut.
    """

    def __init__(self, tokens: int = TOKENS, segments: int = SEGMENTS, loss: int = TOKENS, window: int = WINDOW, cut: bool = True, min_piece: int = MIN_PIECE):
        self.caps = np.array([tokens, segments, loss], dtype=np.float64)
        self.window, self.cut, self.min_piece = window, cut, min_piece
        self.need = np.zeros((window, 3))
        self.free = list(range(window - 1, -1, -1))
        self.wait: dict[int, tuple] = {}
        self.sequence = 0
        self._reset()

    def _reset(self) -> None:
        self.left, self.offset, self.open = self.caps.copy(), 0, []

    def add(self, key, ids: np.ndarray, loss: int | None = None) -> Iterator[tuple]:
        room, total, start = int(self.caps[0]), len(ids), 0
        rate = (total if loss is None else loss) / max(1, total)
        if not self.cut and rate * total > self.caps[2]:
            raise ValueError(f"an example has {rate * total:.0f} loss-bearing tokens; a sequence has room for {self.caps[2]:.0f}")
        while total - start >= room and rate * room <= self.caps[2]:
            yield key, start, ids[start : start + room], total, self.sequence, 0
            self.sequence, start = self.sequence + 1, start + room
        limit = room if rate * room <= self.caps[2] else max(1, int(self.caps[2] / rate))
        while start < total:
            part = ids[start : start + limit]
            slot = self.free.pop()
            self.need[slot] = len(part), 1, rate * len(part)
            self.wait[slot] = (key, start, part, total, rate)
            start += len(part)
            while not self.free:
                yield from self._place()

    def finish(self) -> Iterator[tuple]:
        while self.wait:
            yield from self._place()
        yield from self._close(last=True)

    def _place(self) -> Iterator[tuple]:
        fits = (self.need <= self.left).all(axis=1) & (self.need[:, 0] > 0)
        if fits.any():
            dots = np.where(fits, (self.need / self.caps**2) @ self.left, -1.0)
            slot = int(dots.argmax())
            key, start, part, total, rate = self.wait.pop(slot)
            self._put(key, start, part, total, rate)
            self.need[slot] = 0
            self.free.append(slot)
        else:
            slot = int(self.need[:, 0].argmax())
            key, start, part, total, rate = self.wait[slot]
            n = min(int(self.left[0]), int(self.left[2] / rate) if rate else len(part))
            if self.cut and self.left[1] >= 1 and n >= self.min_piece and n < len(part):
                self._put(key, start, part[:n], total, rate)
                self.wait[slot] = (key, start + n, part[n:], total, rate)
                self.need[slot] = len(part) - n, 1, rate * (len(part) - n)
            yield from self._close()
            return
        if self.left[0] < 1 or self.left[1] < 1:
            yield from self._close()

    def _put(self, key, start, part, total, rate) -> None:
        self.open.append((key, start, part, total))
        self.left -= (len(part), 1, rate * len(part))

    def _close(self, last: bool = False) -> Iterator[tuple]:
        held = sum(len(p) for _, _, p, _ in self.open)
        sizes = [held]
        if last and self.cut and held < self.caps[0]:
            sizes = [1 << b for b in range(held.bit_length() - 1, -1, -1) if held >> b & 1]
        todo = list(reversed(self.open))
        for size in sizes if held else []:
            offset = 0
            while offset < size:
                key, start, part, total = todo.pop()
                n = min(len(part), size - offset)
                yield key, start, part[:n], total, self.sequence, offset
                offset += n
                if n < len(part):
                    todo.append((key, start + n, part[n:], total))
            self.sequence += 1
        self._reset()


class ByteBpe:
    """Ids of a `tokenizers` vocabulary file.

    Where a text has only letters whose classes are settled in every Unicode version and none of
    the special strings, the same merges run in tiktoken, which is several times faster.
    """

    def __init__(self, path: str):
        import json

        import regex
        import tiktoken
        from tokenizers import Tokenizer

        from .bpe import byte_letters

        self.full = Tokenizer.from_file(path)
        described = json.loads(Path(path).read_text(encoding="utf-8"))
        back = {c: i for i, c in enumerate(byte_letters())}
        self.special = [t["content"] for t in described.get("added_tokens", [])]
        ranks = {bytes(back[c] for c in piece): i for piece, i in described["model"]["vocab"].items() if piece not in self.special}
        # The pattern of byte-level pre-tokenisers is a fixed value of the format.
        pattern = r"""'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"""
        self.fast = tiktoken.Encoding("plain", pat_str=pattern, mergeable_ranks=ranks, special_tokens={})
        self.odd = regex.compile("|".join([r"[^\t\n\r\x20-\x7e\xa1-ɏ]", *map(regex.escape, self.special)])).search

    def __call__(self, text: str) -> np.ndarray:
        if self.odd(text):
            return np.array(self.full.encode(text, add_special_tokens=False).ids, dtype="<u4")
        return np.asarray(self.fast.encode_to_numpy(text, allowed_special=set(), disallowed_special=()), dtype="<u4")


@lru_cache(maxsize=2)
def tokenizer(path: str) -> ByteBpe:
    return ByteBpe(path)


def pack_documents(df: DataFrame, path: str, tokens: int = TOKENS, segments: int = SEGMENTS, end_id: int = END, id_col: str = "doc_id", text_col: str = "text", with_ids: bool = False) -> DataFrame:
    """Pieces of all texts: doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset (and ids).

    Every token of a document bears loss. sequence_id is the task's number in the high bits and
    its own count in the low 32.
    """
    schema = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long" + ", ids array<int>" * with_ids

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode, packer, first = tokenizer(path), VectorPacker(tokens, segments, tokens), TaskContext.get().partitionId() << 32

        def table(rows: list[tuple]) -> pa.RecordBatch:
            doc, start, part, total, seq, off = zip(*rows, strict=True)
            cols = [pa.array(doc, pa.int64()), pa.array(start, pa.int64()), pa.array(map(len, part), pa.int64()), pa.array([zlib.crc32(p) for p in part], pa.int64()), pa.array(total, pa.int64()), pa.array([first + s for s in seq], pa.int64()), pa.array(off, pa.int64())]
            names = ["doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset"]
            return pa.RecordBatch.from_arrays(cols + [pa.array([p.astype(np.int32) for p in part], pa.list_(pa.int32()))] * with_ids, names=names + ["ids"] * with_ids)

        rows: list[tuple] = []
        for part in parts(batches):
            for doc, text in zip(part.column(0).to_pylist(), part.column(1).to_pylist(), strict=True):
                ids = np.append(encode(text), np.array([end_id], "<u4"))
                rows.extend(packer.add(doc, ids))
            if rows:
                yield table(rows)
                rows = []
        rows.extend(packer.finish())
        if rows:
            yield table(rows)

    return keyed_text(df, id_col, text_col).mapInArrow(run, schema)
