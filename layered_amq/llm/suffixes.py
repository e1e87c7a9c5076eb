"""Repeated passages of at least 100 bytes, by a logarithmic family of sampled suffix arrays.

Which bytes go: each byte covered by a 100-byte string that also starts earlier, in a document
of smaller id or earlier in the same one. Overlaps count; strings are judged on the input.

Suffixes are sampled by content: of the 40-byte strings inside a 100-byte string, the one with
the least hash is its anchor, so equal 100-byte strings have equal anchors at equal places.
Neighbouring starts with one anchor make a run, of up to 160 bytes around it.

1. Hashes of anchors are counted, once for each batch of documents. A run whose anchor occurs
   once holds nothing repeated; the others go on with their bytes.
2. Each batch makes a suffix array: the suffixes at its anchors as far as their runs go, in the
   order of their bytes, then of the bytes before them, each with its first place. Arrays are
   dealt by anchor. Where they meet, a family of sorted levels takes one batch after the other,
   levels of equal size merge, and each batch is scanned against the levels: a run that is
   there with an earlier place is repeated as a whole. Neighbours that agree in their anchor and
   not in all of their run are compared start by start, again in order of bytes.
3. Marks are joined with the texts, and covered bytes are cut.

Bytes decide everywhere; hashes choose anchors and buckets, and rule out what is there once. A
run occurs once for each batch in what is dealt, however often it is in the batch. The runs of
the `HOT` most frequent anchors are dealt start by start, by a hash of the 100-byte string, so
an anchor that very many different passages share is in no bucket of its own.

Defined results: null or empty text has nothing to remove; a null id sorts first; rows that
repeat an id with the same text are one document, and each gets its result (with other texts,
a place that goes in one of them goes in all); an empty table gives an empty result.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import keyed_text, materialise, parts, tidy
from .packed import SCHEMA, bucket_count, deal, gather

LENGTH = 100
ANCHOR = 40
WINDOW = LENGTH - ANCHOR + 1
NULL_ID = -(1 << 63)

_U = np.uint64
_BASE = 0x9E3779B97F4A7C15
_BYTES = np.random.Generator(np.random.PCG64(20240229)).integers(1, 1 << 63, 256, dtype=np.uint64)

BEFORE = LENGTH - ANCHOR
#: An anchor's hash, the number of its run in a document, and how often its batch has it; 0: told by the batch itself.
GRAM = np.dtype([("key", "<u8"), ("doc", "<i8"), ("at", "<u4"), ("count", "<u4")])
#: A sampled suffix: up to LENGTH bytes from the anchor on, up to BEFORE bytes before it, both filled up with zeros,
#: and their lengths; its document, and the anchor's place there.
SUFFIX = np.dtype([("text", f"S{LENGTH + BEFORE + 2}"), ("doc", "<i8"), ("at", "<u4")])
SENT = "bucket int, payload binary, doc long, marks binary"
MARKS = "doc long, marks binary"
#: Occurrences from which an anchor may be hot, the most hot anchors (so a broadcast of 8 MB at most), and starts compared at once.
FREQUENT = 20_000
HOT = 1_000_000
STARTS = 400_000
PIECE = 512 << 10
#: Bits for a place beside a hash where least hashes are looked for; longer texts are looked through in parts.
PLACE_BITS = 24


def _power(n: int) -> np.uint64:
    return _U(pow(_BASE, n, 1 << 64))


def _mix(h: np.ndarray) -> np.ndarray:
    h = (h ^ (h >> _U(29))) * _U(0xBF58476D1CE4E5B9)
    return h ^ (h >> _U(32))


def _anchors(grams: np.ndarray, bits: int) -> np.ndarray:
    """For each window of WINDOW hashes the place of the least, by all but the lowest `bits` bits; of equal ones the first.

    Places are counted within parts of as many windows as the bits have room for; parts share WINDOW - 1 hashes.
    """
    count = len(grams) - WINDOW + 1
    out = np.empty(count, np.int64)
    step = (1 << bits) - WINDOW + 1
    for begin in range(0, count, step):
        part = grams[begin : begin + step + WINDOW - 1]
        low = (part >> _U(bits) << _U(bits)) | np.arange(len(part), dtype=np.uint64)
        w = 1
        while 2 * w <= WINDOW:
            low = np.minimum(low[:-w], low[w:])
            w *= 2
        n = len(part) - WINDOW + 1
        low = np.minimum(low[:n], low[WINDOW - w : WINDOW - w + n])
        out[begin : begin + n] = (low & _U((1 << bits) - 1)).astype(np.int64) + begin
    return out


class Text:
    """Anchors and hashes of documents laid end to end, of any length."""

    def __init__(self, raws: list[bytes], bits: int = PLACE_BITS):
        self.sizes = np.array([len(r) for r in raws], dtype=np.int64)
        self.begins = np.cumsum(self.sizes) - self.sizes
        t = self.bytes = np.frombuffer(b"".join(raws), np.uint8)
        n = len(t)
        self.first = self.last = self.place = self.doc = np.zeros(0, np.int64)
        if n < LENGTH or not (self.sizes >= LENGTH).any():
            return
        h1 = _BYTES[t]
        h = {1: h1}
        for w in (1, 2, 4, 8, 16):
            h[2 * w] = h[w][:-w] * _power(w) + h[w][w:]
        grams = _mix(h[32][: n - ANCHOR + 1] * _power(8) + h[8][32 : 32 + n - ANCHOR + 1])
        self.grams = grams
        anchor = _anchors(grams, bits)
        doc = np.repeat(np.arange(len(raws)), self.sizes)[: n - LENGTH + 1]
        ok = np.arange(n - LENGTH + 1) + LENGTH <= (self.begins + self.sizes)[doc]
        new = np.empty(len(anchor), bool)
        new[0] = True
        new[1:] = (anchor[1:] != anchor[:-1]) | (doc[1:] != doc[:-1])
        firsts = np.flatnonzero(ok & new)
        # A run ends before the next change, or where its document has no room for another string.
        stop = np.flatnonzero(ok & np.append(new[1:] | ~ok[1:], True))
        self.first, self.last, self.place, self.doc = firsts, stop, anchor[firsts], doc[firsts]

    def grams_of_runs(self) -> np.ndarray:
        """Anchors are least hashes; mixed again, they spread over all buckets."""
        return _mix(self.grams[self.place] + _U(1)) if len(self.first) else np.zeros(0, np.uint64)

    def numbers(self) -> np.ndarray:
        """The number of each run in its document."""
        return np.arange(len(self.first)) - np.searchsorted(self.doc, self.doc)

    def suffixes(self, which: np.ndarray, ids: np.ndarray) -> np.ndarray:
        """The sampled suffixes of some runs."""
        place, after = self.place[which], (self.last - self.place)[which] + LENGTH
        return _records(self.around(place), after, (self.place - self.first)[which], ids[self.doc[which]], place - self.begins[self.doc[which]])

    def starts(self, which: np.ndarray, ids: np.ndarray) -> np.ndarray:
        """Every start of some runs, as a suffix of 100 bytes with nothing before it."""
        size = (self.last - self.first)[which] + 1
        at = np.repeat(self.first[which] - (np.cumsum(size) - size), size) + np.arange(size.sum())
        doc, n = np.repeat(self.doc[which], size), len(at)
        return _records(self.around(at), np.full(n, LENGTH), np.zeros(n, np.int64), ids[doc], at - self.begins[doc])

    def around(self, at: np.ndarray) -> np.ndarray:
        """Rows of BEFORE bytes before each place and LENGTH from it on."""
        t = np.concatenate([np.zeros(BEFORE, np.uint8), self.bytes, np.zeros(LENGTH, np.uint8)])
        return np.lib.stride_tricks.sliding_window_view(t, BEFORE + LENGTH)[at]


def _records(rows: np.ndarray, after: np.ndarray, before: np.ndarray, doc: np.ndarray, at: np.ndarray) -> np.ndarray:
    col = np.arange(BEFORE + LENGTH)
    rows = rows * ((col >= BEFORE - before[:, None]) & (col < BEFORE + after[:, None]))
    out = np.zeros(len(rows), SUFFIX)
    text = np.concatenate([rows[:, BEFORE:], rows[:, :BEFORE], after[:, None].astype(np.uint8), before[:, None].astype(np.uint8)], axis=1)
    out["text"] = text.reshape(-1).view(SUFFIX["text"])
    out["doc"], out["at"] = doc, at
    return out


def _widths(records: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(bytes of the texts, bytes from the anchor on, bytes before it)."""
    text = np.ascontiguousarray(records["text"]).view(np.uint8).reshape(-1, LENGTH + BEFORE + 2)
    return text, text[:, -2].astype(np.int64), text[:, -1].astype(np.int64)


def suffix_array(records: np.ndarray) -> np.ndarray:
    """Suffixes in the order of their bytes, each with its first place."""
    order = np.lexsort((records["at"], records["doc"]))
    every = records[order[np.argsort(records["text"][order], kind="stable")]]
    return every[np.append(True, every["text"][1:] != every["text"][:-1])] if len(every) else every


def merge(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """One suffix array of two: the sort finds two ordered parts and merges them; of equal suffixes the earlier place stays."""
    every = np.concatenate([a, b])
    every = every[np.argsort(every["text"], kind="stable")]
    twice = np.flatnonzero(every["text"][1:] == every["text"][:-1])
    x, y = every[twice], every[twice + 1]
    swap = (y["doc"] < x["doc"]) | (y["doc"] == x["doc"]) & (y["at"] < x["at"])
    every[twice[swap]] = y[swap]
    keep = np.ones(len(every), bool)
    keep[twice + 1] = False
    return every[keep]


class IndexFamily:
    """Levels of sorted suffixes, each with its first place; levels of one size class merge."""

    def __init__(self):
        self.levels: list[np.ndarray] = []

    def add(self, array: np.ndarray) -> None:
        """Take the suffix array of a batch."""
        self.levels.append(array)
        while len(self.levels) > 1 and len(self.levels[-2]) < 2 * len(self.levels[-1]):
            b, a = self.levels.pop(), self.levels.pop()
            self.levels.append(merge(a, b))

    def earlier(self, array: np.ndarray) -> np.ndarray:
        """Scan an array against the levels: whether a suffix is there with an earlier place."""
        out = np.zeros(len(array), bool)
        for level in self.levels:
            at = np.minimum(np.searchsorted(level["text"], array["text"]), len(level) - 1)
            met = level[at]
            before = (met["doc"] < array["doc"]) | (met["doc"] == array["doc"]) & (met["at"] < array["at"])
            out |= (met["text"] == array["text"]) & before
        return out

    def merged(self) -> np.ndarray:
        out = self.levels[-1]
        for level in self.levels[-2::-1]:
            out = merge(level, out)
        return out


def marks_of_runs(records: np.ndarray) -> np.ndarray:
    """Marks of all starts of a run: the first of them, and in the low byte how many."""
    _, after, before = _widths(records)
    return (records["at"] - before).astype(np.uint64) << _U(8) | (after + before - LENGTH + 1).astype(np.uint64)


def repeated_starts(first: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(documents, marks) of starts with an earlier equal string, of suffixes in order with none repeated as a whole.

    Only suffixes that agree in their anchor with a neighbour can have such starts.
    """
    if len(first) < 2:
        return np.zeros(0, np.int64), np.zeros(0, np.uint64)
    text, after, before = _widths(first)
    same = (text[1:, :ANCHOR] == text[:-1, :ANCHOR]).all(axis=1)
    some = np.flatnonzero(np.append(same, False) | np.append(False, same))
    size = (after + before - LENGTH + 1)[some]
    group = np.cumsum(~np.append(False, same))[some]
    docs, marks = [np.zeros(0, np.int64)], [np.zeros(0, np.uint64)]
    # Whole groups of an anchor, of about STARTS starts at a time.
    part = (np.cumsum(size) - size) // STARTS
    part = np.maximum.accumulate(np.where(np.append(True, group[1:] != group[:-1])[: len(some)], part, 0))
    cuts = np.append(np.flatnonzero(np.append(True, part[1:] != part[:-1])[: len(some)]), len(some))
    for lo, hi in zip(cuts[:-1], cuts[1:], strict=True):
        rows, n = some[lo:hi], size[lo:hi]
        flat = np.concatenate([text[rows, LENGTH : LENGTH + BEFORE], text[rows, :LENGTH]], axis=1).reshape(-1)
        of = np.repeat(np.arange(len(rows)), n)
        at = BEFORE - np.repeat(before[rows] + np.cumsum(n) - n, n) + np.arange(n.sum())
        strings = np.lib.stride_tricks.sliding_window_view(flat, LENGTH)[of * (BEFORE + LENGTH) + at].reshape(-1).view(f"S{LENGTH}")
        doc, place = first["doc"][rows][of], first["at"][rows].astype(np.int64)[of] + at - BEFORE
        order = np.lexsort((place, doc))
        order = order[np.argsort(strings[order], kind="stable")]
        again = order[1:][strings[order[1:]] == strings[order[:-1]]]
        docs.append(doc[again])
        marks.append(place[again].astype(np.uint64) << _U(8) | _U(1))
    return np.concatenate(docs), np.concatenate(marks)


def _texts(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[np.ndarray, list[bytes]]]:
    for part in parts(batches):
        ids = np.array([NULL_ID if i is None else i for i in part.column(0).to_pylist()], np.int64)
        yield ids, [t.encode("utf-8", "surrogatepass") for t in part.column(1).to_pylist()]


def _deal_grams(buckets: int):
    """Anchors by hash, each once for a batch; of those that the batch has more often, all others as told, dealt by document."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for ids, raws in _texts(batches):
            held = []
            for lo, hi in _pieces(raws):
                text = Text(raws[lo:hi])
                out = np.zeros(len(text.first), GRAM)
                out["key"], out["doc"], out["at"] = text.grams_of_runs(), ids[lo:hi][text.doc], text.numbers()
                held.append(out)
            every = np.concatenate(held) if held else np.zeros(0, GRAM)
            every = every[np.argsort(every["key"], kind="stable")]
            if not len(every):
                continue
            starts = np.flatnonzero(np.append(True, every["key"][1:] != every["key"][:-1]))
            every["count"][starts] = np.diff(np.append(starts, len(every)))
            told = every["count"] == 0
            every["key"][told] = _mix(every["doc"][told].astype(np.uint64))
            yield from deal(every, "key", buckets)

    return run


def _judge_grams(frequent: int):
    """(doc, marks) with the numbers of runs whose anchor occurs again; (key, count) of frequent anchors."""

    def answer(batches: list[np.ndarray]) -> Iterator[pa.RecordBatch]:
        every = np.concatenate(batches)
        told, every = every[every["count"] == 0], every[every["count"] > 0]
        every = every[np.argsort(every["key"], kind="stable")]
        if len(every):
            starts = np.flatnonzero(np.append(True, every["key"][1:] != every["key"][:-1]))
            count = np.add.reduceat(every["count"].astype(np.int64), starts)
            some = np.flatnonzero(count >= frequent)
            if len(some):
                n = len(some)
                yield pa.RecordBatch.from_arrays([pa.nulls(n, pa.int64()), pa.nulls(n, pa.binary()), pa.array(every["key"][starts[some]].view(np.int64)), pa.array(count[some])], names=["doc", "marks", "key", "count"])
            every = every[np.repeat(count > 1, np.diff(np.append(starts, len(every))))]
        every = np.concatenate([every, told])
        if len(every):
            rows = _by_doc(every["doc"], every["at"].astype("<u4"))
            yield pa.RecordBatch.from_arrays([*rows.columns, pa.nulls(rows.num_rows, pa.int64()), pa.nulls(rows.num_rows, pa.int64())], names=["doc", "marks", "key", "count"])

    return answer


def _pieces(raws: list[bytes], limit: int = PIECE) -> Iterator[tuple[int, int]]:
    """Ranges of documents of about `limit` bytes together."""
    lo, held = 0, 0
    for i, r in enumerate(raws):
        if held and held + len(r) > limit:
            yield lo, i
            lo, held = i, 0
        held += len(r)
    if lo < len(raws):
        yield lo, len(raws)


def _by_doc(doc: np.ndarray, values: np.ndarray) -> pa.RecordBatch:
    """Rows (doc, marks): the values of each document as bytes."""
    order = np.argsort(doc, kind="stable")
    doc, values = doc[order], values[order]
    starts = np.concatenate([[0], np.flatnonzero(np.diff(doc)) + 1])
    ends = np.append(starts[1:], len(doc))
    return pa.RecordBatch.from_arrays([pa.array(doc[starts]), pa.array([values[a:b].tobytes() for a, b in zip(starts, ends, strict=True)], pa.binary())], names=["doc", "marks"])


def _unpack(marks: list[bytes] | None, dtype: str) -> np.ndarray:
    return np.frombuffer(b"".join(marks or []), dtype)


def _sent(records: np.ndarray, key: np.ndarray, buckets: int) -> Iterator[pa.RecordBatch]:
    """A batch's suffix array, dealt by key and compressed; what it has itself at an earlier place is told at once."""
    order = np.lexsort((records["at"], records["doc"]))
    order = order[np.argsort(records["text"][order], kind="stable")]
    records, key = records[order], key[order]
    head = np.append(True, records["text"][1:] != records["text"][:-1])
    of = np.flatnonzero(head)[np.cumsum(head) - 1]
    again = ~head & ((records["doc"] != records["doc"][of]) | (records["at"] != records["at"][of]))
    if again.any():
        told = _by_doc(records["doc"][again], marks_of_runs(records[again]))
        to = (_mix(told.column(0).to_numpy().view(np.uint64)) >> _U(40)).astype(np.int32) % buckets
        yield pa.RecordBatch.from_arrays([pa.array(to), pa.nulls(len(to), pa.binary()), *told.columns], names=["bucket", "payload", "doc", "marks"])
    records, key = records[head], key[head]
    to = ((key >> _U(32)) * _U(buckets) >> _U(32)).astype(np.int32)
    order = np.argsort(to, kind="stable")
    records, to = records[order], to[order]
    cuts = np.append(np.flatnonzero(np.append(True, to[1:] != to[:-1])), len(to))
    pack = zstandard.ZstdCompressor(level=1)
    payload = [pack.compress(records[a:b].tobytes()) for a, b in zip(cuts[:-1], cuts[1:], strict=True)]
    n = len(payload)
    yield pa.RecordBatch.from_arrays([pa.array(to[cuts[:-1]]), pa.array(payload, pa.binary()), pa.nulls(n, pa.int64()), pa.nulls(n, pa.binary())], names=["bucket", "payload", "doc", "marks"])


def _deal_suffixes(buckets: int, hot):
    """From (doc, z, marks): suffix arrays of the runs that are marked."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        unzip, frequent = zstandard.ZstdDecompressor(), np.frombuffer(hot.value, "<u8")
        for batch in parts(batches, limit=1 << 20):
            ids = batch.column(0).to_numpy()
            raws = [unzip.decompress(z) for z in batch.column(1).to_pylist()]
            marked = [np.sort(_unpack(m, "<u4")) for m in batch.column(2).to_pylist()]
            records, keys = [], []
            for lo, hi in _pieces(raws):
                text = Text(raws[lo:hi])
                # A run's number in its document, counted on through the piece.
                base = np.searchsorted(text.doc, np.arange(hi - lo + 1))
                which = np.concatenate([m[m < base[i + 1] - base[i]] + base[i] for i, m in enumerate(marked[lo:hi])]).astype(np.int64)
                key = text.grams_of_runs()[which]
                common = frequent[np.minimum(np.searchsorted(frequent, key), len(frequent) - 1)] == key if len(frequent) else np.zeros(len(key), bool)
                for some in np.array_split(which[~common], len(which) // 20_000 + 1):
                    records.append(text.suffixes(some, ids[lo:hi]))
                keys.append(key[~common])
                if common.any():
                    one = text.starts(which[common], ids[lo:hi])
                    records.append(one)
                    keys.append(np.array([int.from_bytes(hashlib.blake2b(x, digest_size=8).digest(), "little") for x in one["text"].tolist()], np.uint64))
            if sum(map(len, records)):
                yield from _sent(np.concatenate(records), np.concatenate(keys), buckets)

    return run


def _meet(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(doc, marks): what batches told, and what the families of the buckets find."""
    unzip = zstandard.ZstdDecompressor()

    def answer(payloads: list[bytes]) -> Iterator[pa.RecordBatch]:
        arrays = [np.frombuffer(unzip.decompress(p), SUFFIX) for p in payloads]
        family = IndexFamily()
        for a in arrays:
            family.add(a)
        docs, marks = repeated_starts(family.merged())
        for a in arrays:
            again = a[family.earlier(a)]
            docs, marks = np.append(docs, again["doc"]), np.append(marks, marks_of_runs(again))
        if len(docs):
            yield _by_doc(docs, marks)
        tidy()

    bucket, held = None, []
    for batch in batches:
        told = batch.filter(batch.column(2).is_valid())
        if told.num_rows:
            yield told.select(["doc", "marks"])
        for b, payload in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
            if not payload.is_valid:
                continue
            if b != bucket:
                if held:
                    yield from answer(held)
                bucket, held = b, []
            held.append(payload.as_py())
    if held:
        yield from answer(held)


def _cut(length: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        unzip = zstandard.ZstdDecompressor()
        for batch in parts(batches, limit=2 << 20):
            out: dict[str, list] = {"doc_id": [], "n_bytes": [], "n_removed": [], "spans": [], "kept": []}
            for doc, z, marks in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                raw = unzip.decompress(z) if z else b""
                spans = removed_spans(len(raw), _unpack(marks, "<u8"), length)
                kept, at = [], 0
                for a, b in spans:
                    kept.append(raw[at:a])
                    at = b
                kept.append(raw[at:])
                for k, v in zip(out, (None if doc == NULL_ID else doc, len(raw), sum(b - a for a, b in spans), [x for s in spans for x in s], b"".join(kept)), strict=True):
                    out[k].append(v)
            types = {"spans": pa.list_(pa.int64()), "kept": pa.binary()}
            yield pa.RecordBatch.from_arrays([pa.array(v, types.get(k, pa.int64())) for k, v in out.items()], names=list(out))

    return run


def removed_spans(size: int, marks: np.ndarray, length: int = LENGTH) -> list[tuple[int, int]]:
    """Maximal byte ranges covered by repeated strings, in a text of `size` bytes."""
    begin = (marks >> _U(8)).astype(np.int64)
    end = np.minimum(begin + (marks & _U(255)).astype(np.int64) - 1 + length, size)
    begin, end = begin[begin < end], end[begin < end]
    if not len(begin):
        return []
    order = np.argsort(begin, kind="stable")
    b, e = begin[order], np.maximum.accumulate(end[order])
    new = np.append(True, b[1:] > e[:-1])
    return list(zip(b[new].tolist(), np.append(e[:-1][new[1:]], e[-1]).tolist(), strict=True))


def repeated_passages(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", frequent: int = FREQUENT) -> DataFrame:
    """doc_id, n_bytes, n_removed, spans (flat array of begin, end), kept (remaining bytes)."""
    docs = keyed_text(df, id_col, text_col)
    buckets = bucket_count(docs)
    runs = materialise(gather(docs.mapInArrow(_deal_grams(buckets), SCHEMA), GRAM, _judge_grams(frequent), "doc long, marks binary, key long, count long"), "anchors")
    common = runs.where("key is not null").orderBy(F.desc("count")).limit(HOT).select("key").toArrow().column(0).to_numpy()
    hot = df.sparkSession.sparkContext.broadcast(np.sort(common.view(np.uint64)).tobytes())
    runs = runs.where("doc is not null").groupBy("doc").agg(F.collect_list("marks").alias("marks"))
    zipped = docs.mapInArrow(_zip, "doc long, z binary")
    sent = zipped.join(runs, "doc").mapInArrow(_deal_suffixes(buckets, hot), SENT)
    marks = sent.repartition("bucket").sortWithinPartitions("bucket").mapInArrow(_meet, MARKS)
    marks = materialise(marks.groupBy("doc").agg(F.collect_list("marks").alias("marks")), "marks")
    return zipped.join(marks, "doc", "left").mapInArrow(_cut(LENGTH), "doc_id long, n_bytes long, n_removed long, spans array<long>, kept binary")


def _zip(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(doc, z): texts compressed, as they are to be shuffled."""
    pack = zstandard.ZstdCompressor(level=3)
    for ids, raws in _texts(batches):
        yield pa.RecordBatch.from_arrays([pa.array(ids), pa.array([pack.compress(r) for r in raws], pa.binary())], names=["doc", "z"])


def passage_digests(df: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256."""
    out = repeated_passages(df, id_col, text_col)
    return out.select("doc_id", "n_bytes", "n_removed", (F.size("spans") / 2).cast("long").alias("n_spans"), F.sha2(F.col("kept"), 256).alias("kept_sha256"))


def brute_removed(docs: list[tuple[int, bytes]], length: int = LENGTH) -> dict[int, list[tuple[int, int]]]:
    """By definition, for tests: every string's first place in a dictionary."""
    seen: dict[bytes, tuple[int, int]] = {}
    out = {}
    for doc, raw in sorted(docs):
        covered = []
        for i in range(len(raw) - length + 1):
            s = raw[i : i + length]
            if seen.setdefault(s, (doc, i)) != (doc, i):
                if covered and covered[-1][1] >= i:
                    covered[-1] = (covered[-1][0], i + length)
                else:
                    covered.append((i, i + length))
        out[doc] = covered
    return out
