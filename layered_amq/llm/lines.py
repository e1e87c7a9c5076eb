"""Line dedup: exact repeats, and near repeats by a segment-partition edit join.

A line goes if an equal line comes earlier (in a document of smaller id, or above it in the
same one), or if a line within `EDITS` edits of it does, judged on the input. Empty lines always
stay; lines of no more than `EDITS` characters, which any others as short are within reach of,
only exact repeats remove.

The join of distinct lines: each is split into EDITS + 1 segments of even length. Two lines
within EDITS edits share a segment of the shorter at a place in the longer that lengths and
segment number restrict to a few; index entries and probes meet in lists by a hash of (length,
segment number, content). A line is a member of a list if one of the list's other lines has a
parity sketch of letter pairs that differs in at most 4 * EDITS bits, as more edits differ by
more. A list's members, with their texts, are then read in order of place, and each looks for
one earlier line by a banded bit-parallel edit distance: what comes out is at most one row for
each line and list, however many of its lines are near to one another. Lists of over LIST
entries skip the sketches: their members are split by segments of what is left of them, as
lines that share a segment are near only if the rests are. Segments that a sample of documents
shows to have very many lines are split in the same way before they are dealt, so that no
bucket gets them whole; the sample decides where lines meet and not what is found.

Entries name a line by 64 bits, which only brings lines together; what decides is the text,
and 128 bits for equal lines.

Defined results: null or empty text is one empty line and stays; a null id sorts first; rows
that repeat an id with the same text are one document, and each gets its result (with other
texts, a line number that goes in one of them goes in all); an empty table gives an empty
result; lines of any length take part whole.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..shipping import ship_package
from .bitset import bloom_of, in_bloom
from .common import keyed_text, materialise, parts, share_of
from .packed import SCHEMA, bucket_count, deal, gather

EDITS = 2
LEAST = 1
LEAST_NEAR = EDITS + 1
LINES = 500
NULL_ID = -(1 << 63)

_U = np.uint64
PLACE = np.dtype([("key", "<u8"), ("rest", "<u8"), ("doc", "<i8"), ("no", "<u4"), ("size", "<u4"), ("seen", "u1")])
#: kind: a number into kinds(), index entries first.
ENTRY = np.dtype([("segment", "<u8"), ("line", "<u8"), ("sketch", "<u4"), ("kind", "u1")])
#: Entries of a list beyond which it is split, documents sampled for lists to split beforehand, the estimated length from
#: which they are, and the most of them (so a broadcast of 1 MB at most).
LIST = 20_000
SAMPLE_DOCS, HOT, HOT_MOST = 2_000, 200_000, 100_000
#: Added to the kinds of entries that were split before they were dealt.
SECOND = 100
ITEM = "segment long, doc long, no long, kind int, text string, rest string"


def _mix(h: np.ndarray) -> np.ndarray:
    h = (h ^ (h >> _U(30))) * _U(0xBF58476D1CE4E5B9)
    h = (h ^ (h >> _U(27))) * _U(0x94D049BB133111EB)
    return h ^ (h >> _U(31))


def digest(line: str) -> bytes:
    return hashlib.blake2b(line.encode("utf-8", "surrogatepass"), digest_size=16).digest()


def _chunks(batches: Iterator[pa.RecordBatch]) -> Iterator[list[tuple[int, int, str, bytes]]]:
    """(doc, number, line, digest) of the lines that aren't empty, from about 2 MB of text at a time."""
    for part in parts(batches, limit=2 << 20):
        yield [
            (NULL_ID if doc is None else doc, no, line, digest(line))
            for doc, text in zip(part.column(0).to_pylist(), part.column(1).to_pylist(), strict=True)
            for no, line in enumerate(text.split("\n"))
            if len(line) >= LEAST
        ]


def _deal_places(buckets: int):
    """Every line's place; of a line's places in a batch all but the first are marked as seen, and dealt by place."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for lines in _chunks(batches):
            out = np.zeros(len(lines), PLACE)
            if not lines:
                continue
            both = np.frombuffer(b"".join(d for *_, d in lines), "<u8").reshape(-1, 2)
            out["key"], out["rest"] = both[:, 0], both[:, 1]
            out["doc"], out["no"], out["size"] = [x[0] for x in lines], [x[1] for x in lines], [len(x[2]) for x in lines]
            out = out[np.lexsort((out["no"], out["doc"], out["rest"], out["key"]))]
            out["seen"][1:] = (out["key"][1:] == out["key"][:-1]) & (out["rest"][1:] == out["rest"][:-1]) & ((out["doc"][1:] != out["doc"][:-1]) | (out["no"][1:] != out["no"][:-1]))
            later = out["seen"] == 1
            out["key"][later] = _mix(out["doc"][later].astype(np.uint64))
            yield from deal(out, "key", buckets)

    return run


def _judge_places(batches: list[np.ndarray]) -> Iterator[pa.RecordBatch]:
    """Rows (line, more, doc, no, exact): first places of lines, and places of exact repeats."""
    every = np.concatenate(batches)
    seen, every = every[every["seen"] == 1], every[every["seen"] == 0]
    every = every[np.lexsort((every["no"], every["doc"], every["rest"], every["key"]))]
    later = np.zeros(len(every), bool)
    same = (every["key"][1:] == every["key"][:-1]) & (every["rest"][1:] == every["rest"][:-1])
    later[1:] = same
    again = same & (every["doc"][1:] == every["doc"][:-1]) & (every["no"][1:] == every["no"][:-1])
    every, later = every[np.append(True, ~again)] if len(every) else every, later[np.append(True, ~again)] if len(every) else later
    out = np.concatenate([every, seen])
    exact = np.concatenate([later, np.ones(len(seen), bool)])
    if len(out):
        line = (out["key"] ^ _mix(out["rest"])).view(np.int64)
        yield pa.RecordBatch.from_arrays([pa.array(line), pa.array(out["rest"].view(np.int64)), pa.array(out["doc"]), pa.array(out["no"].astype(np.int64)), pa.array(exact)], names=["line", "more", "doc", "no", "exact"])


def cut(size: np.ndarray, i: int, edits: int) -> tuple[np.ndarray, np.ndarray]:
    """(begin, length) of segment i of edits + 1 of even length; the longer ones come last."""
    parts = edits + 1
    short, longer = size // parts, parts - size % parts
    return short * i + np.maximum(0, i - longer), short + (i >= longer)


def kinds(edits: int) -> list[tuple[int, int, int, int]]:
    """(role, less, segment, shift) of each kind of entry: role -1 for the index, else as `less`.

    A probe looks for lines that are `less` shorter; its shifts are those that a match with i
    edits before it, or edits - i after it, can have.
    """
    index = [(-1, 0, i, 0) for i in range(edits + 1)]
    return index + [(less, less, i, shift) for less in range(edits + 1) for i in range(edits + 1) for shift in range(max(-i, less - (edits - i)), min(i, less + edits - i) + 1)]


class Segments:
    """Hashes of substrings of many lines at once, by sums of weighted letters."""

    _up = _down = np.ones(1, np.uint64)

    def __init__(self, lines: list[str]):
        self.size = np.array([len(x) for x in lines], np.int64)
        self.begin = np.cumsum(self.size) - self.size
        code = np.frombuffer("".join(lines).encode("utf-32-le", "surrogatepass"), "<u4").astype(np.uint64)
        n = len(code) + 1
        if len(Segments._up) < n:
            base = 0x9E3779B97F4A7C15
            for name, b in (("_up", base), ("_down", pow(base, -1, 1 << 64))):
                powers = np.full(n, b, np.uint64)
                powers[0] = 1
                setattr(Segments, name, np.multiply.accumulate(powers))
        letter = _mix(code + _U(1))
        self.sums = np.concatenate([np.zeros(1, np.uint64), np.cumsum(letter * Segments._up[: n - 1])])
        bit = _U(1) << (_mix(letter[:-1] * _U(3) + letter[1:]) >> _U(59)) if n > 2 else np.zeros(0, np.uint64)
        # Pairs across a line's end belong to no line.
        bit = np.append(bit, _U(0))
        bit[(self.begin + self.size - 1)[self.size > 0]] = 0
        self.sketch = np.bitwise_xor.reduceat(bit, self.begin).astype(np.uint32)

    def hashes(self, which: np.ndarray, begin: np.ndarray, length: np.ndarray, size: np.ndarray, segment: int) -> np.ndarray:
        a = self.begin[which] + begin
        h = (self.sums[a + length] - self.sums[a]) * Segments._down[a]
        return _mix(h ^ _mix(size.astype(np.uint64) * _U(64) + _U(segment)))


def segment_entries(lines: list[str], names: np.ndarray, edits: int = EDITS, role: np.ndarray | None = None, within: np.ndarray | None = None) -> np.ndarray:
    """Entries of each line: for the index, and probes for lines as long or up to `edits` shorter.

    role: only entries of this role for each line. within: the list that each line is split from.
    """
    seg, every = Segments(lines), np.arange(len(lines))
    parts: list[np.ndarray] = []
    for kind, (wanted, less, i, shift) in enumerate(kinds(edits)):
        which = every if role is None else np.flatnonzero(role == wanted)
        size = seg.size[which] - less
        begin, length = cut(size, i, edits)
        at = begin + shift
        ok = (at >= 0) & (at + length <= seg.size[which]) & (size > edits)
        which, at, length, size = which[ok], at[ok], length[ok], size[ok]
        e = np.zeros(len(which), ENTRY)
        e["segment"], e["line"], e["sketch"], e["kind"] = seg.hashes(which, at, length, size, i), names[which], seg.sketch[which], kind
        if within is not None:
            e["segment"] = _mix(e["segment"] + within[which])
        parts.append(e)
    return np.concatenate(parts)


def _left(line: str, kind: tuple[int, int, int, int], edits: int) -> str:
    """A line without the segment that an entry of this kind has of it."""
    _, less, i, shift = kind
    begin, length = (int(x) for x in cut(np.int64(len(line) - less), i, edits))
    return line[: begin + shift] + line[begin + shift + length :]


def _distinct(lines: list[tuple[int, int, str, bytes]], edits: int) -> tuple[list[str], np.ndarray]:
    """A chunk's distinct lines that are long enough for the join, and their names."""
    first = {d: line for *_, line, d in lines if len(line) > edits}
    both = np.frombuffer(b"".join(first), "<u8").reshape(-1, 2)
    return list(first.values()), both[:, 0] ^ _mix(both[:, 1])


def _segment_counts(edits: int):
    """(segment, n): index entries of each chunk's distinct lines, of segments that several have."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for lines in _chunks(batches):
            texts, names = _distinct(lines, edits)
            found = [segment_entries(texts[i : i + LINES], names[i : i + LINES], edits, np.full(len(texts[i : i + LINES]), -1))["segment"] for i in range(0, len(texts), LINES)]
            segment, n = np.unique(np.concatenate(found) if found else np.zeros(0, np.uint64), return_counts=True)
            yield pa.RecordBatch.from_arrays([pa.array(segment[n > 1].view(np.int64)), pa.array(n[n > 1].astype(np.int64))], names=["segment", "n"])

    return run


def hot_segments(docs: DataFrame, edits: int, hot: int, sample_docs: int = SAMPLE_DOCS) -> np.ndarray:
    """Segments of `hot` lines or more, as a sample of documents lets one expect; ascending."""
    count = docs.count()
    below, numbers = share_of(count, sample_docs)
    least = max(2, hot * min(1.0, sample_docs / max(1, count)))
    sample = docs.where(F.pmod(F.xxhash64("doc_id"), F.lit(numbers)) < below).mapInArrow(_segment_counts(edits), "segment long, n long")
    found = sample.groupBy("segment").agg(F.sum("n").alias("n")).where(F.col("n") >= least).orderBy(F.desc("n")).limit(HOT_MOST)
    return np.sort(found.select("segment").toArrow().column(0).to_numpy().view(np.uint64))


def _deal_entries(buckets: int, edits: int, hot):
    known = kinds(edits)

    def again(e: np.ndarray, texts: list[str]) -> np.ndarray:
        """Entries of hot segments in place of one by the segments of what is left; where that is too short, the entry stays."""
        common = hot.value
        is_hot = common[np.minimum(np.searchsorted(common, e["segment"]), len(common) - 1)] == e["segment"]
        at = np.flatnonzero(is_hot)
        left = [_left(texts[i], known[k], edits) for i, k in zip(e["line"][at].tolist(), e["kind"][at].tolist(), strict=True)]
        role = np.array([known[k][0] for k in e["kind"][at].tolist()], np.int64)
        go = np.array([len(x) for x in left], np.int64) - np.maximum(role, 0) > edits
        if not go.any():
            return e
        at, left, role = at[go], [x for x, g in zip(left, go, strict=True) if g], role[go]
        more = [segment_entries(left[i : i + LINES], e["line"][at[i : i + LINES]], edits, role[i : i + LINES], e["segment"][at[i : i + LINES]]) for i in range(0, len(left), LINES)]
        more = np.concatenate(more)
        more["kind"] += SECOND
        keep = np.ones(len(e), bool)
        keep[at] = False
        return np.concatenate([e[keep], more])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for lines in _chunks(batches):
            texts, names = _distinct(lines, edits)
            if not texts:
                continue
            out = []
            # A few hundred lines at a time: the hashes of that many letters fit a core's cache.
            for i in range(0, len(texts), LINES):
                part = texts[i : i + LINES]
                e = segment_entries(part, np.arange(len(part), dtype=np.uint64), edits)
                if len(hot.value):
                    e = again(e, part)
                e["line"] = names[i : i + LINES][e["line"].astype(np.int64)]
                out.append(e)
            yield from deal(np.concatenate(out), "segment", buckets)

    return run


def _meet(edits: int, limit: int):
    """(segment, line, kind, long): the members of lists that have lines with close sketches, or too many for a look."""

    def answer(batches: list[np.ndarray]) -> Iterator[pa.RecordBatch]:
        every = np.concatenate(batches)
        every = every[np.lexsort((every["line"], every["kind"], every["segment"]))]  # index entries first, as their kinds are
        same = (every["segment"][1:] == every["segment"][:-1]) & (every["line"][1:] == every["line"][:-1]) & (every["kind"][1:] == every["kind"][:-1])
        every = every[np.append(True, ~same)]
        starts = np.append(np.flatnonzero(np.append(True, every["segment"][1:] != every["segment"][:-1])), len(every))
        sizes = np.diff(starts)
        member, long = np.zeros(len(every), bool), np.zeros(len(every), bool)
        for s, n in zip(starts[:-1][sizes > 1], sizes[sizes > 1], strict=True):
            group = every[s : s + n]
            second = int(group["kind"][0] >= SECOND) * SECOND
            split = int(np.searchsorted(group["kind"], second + edits + 1))
            held, probes = group[:split], group[split:]
            if not split or split == n or n == 2 and held["line"][0] == probes["line"][0]:
                continue
            if n > limit:
                member[s : s + n], long[s : s + n] = True, not second
                continue
            step = max(1, 2_000_000 // split)
            for k in range(0, len(probes), step):
                p = probes[k : k + step]
                close = np.bitwise_count(held["sketch"][:, None] ^ p["sketch"][None, :]) <= 4 * edits
                close &= held["line"][:, None] != p["line"][None, :]
                member[s : s + split] |= close.any(axis=1)
                member[s + split + k : s + split + k + len(p)] |= close.any(axis=0)
        if member.any():
            m = every[member]
            yield pa.RecordBatch.from_arrays([pa.array(m["segment"].view(np.int64)), pa.array(m["line"].view(np.int64)), pa.array(m["kind"].astype(np.int32)), pa.array(long[member])], names=["segment", "line", "kind", "long"])

    return answer


def within(a: str, b: str, edits: int) -> bool:
    """Whether two strings are within so many edits: banded, bit-parallel, after the common ends are cut.

    The band of 2 * edits + 1 diagonals is one machine word that moves down a row with each
    column. Its last diagonal's value is followed to the last row, then along that row.
    """
    if len(a) > len(b):
        a, b = b, a
    if len(b) - len(a) > edits:
        return False
    lo, hi = 0, len(a)
    while lo < hi:
        mid = (lo + hi + 1) // 2
        lo, hi = (mid, hi) if a[lo:mid] == b[lo:mid] else (lo, mid - 1)
    a, b = a[lo:], b[lo:]
    lo, hi = 0, len(a)
    while lo < hi:
        mid = (lo + hi + 1) // 2
        lo, hi = (mid, hi) if a[len(a) - mid : len(a) - lo] == b[len(b) - mid : len(b) - lo] else (lo, mid - 1)
    a, b = a[: len(a) - lo], b[: len(b) - lo]
    if not a or len(b) <= edits:
        return len(b) <= edits
    m, n, k = len(b), len(a), edits
    mask, last = (1 << 2 * k + 1) - 1, 1 << 2 * k
    up, down = mask & ~((1 << k) - 1), 0
    score = k
    for j in range(n):
        c, match = a[j], 0
        for bit in range(max(0, k - j), min(2 * k + 1, m - j + k)):
            if b[j - k + bit] == c:
                match |= 1 << bit
        diagonal = ((((match & up) + up) ^ up) | match | down) & mask
        right = (down | ~(diagonal | up)) & mask
        left = diagonal & up
        if j + k < m:
            score += not diagonal & last
        else:
            row = 1 << (m - 1 - j + k)
            score += bool(right & row) - bool(left & row)
        shifted = diagonal >> 1
        up, down = (left | ~(shifted | right)) & mask, shifted & right
    return score <= edits


def _wanted_lines(bits, size: int):
    """(line, more, text) of the lines that the filter has, once a batch."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for lines in _chunks(batches):
            first = {d: line for *_, line, d in lines}
            if not first:
                continue
            both = np.frombuffer(b"".join(first), "<u8").reshape(-1, 2)
            names = both[:, 0] ^ _mix(both[:, 1])
            at = np.flatnonzero(in_bloom(bits.value, size, names))
            texts = list(first.values())
            yield pa.RecordBatch.from_arrays([pa.array(names[at].view(np.int64)), pa.array(both[at, 1].view(np.int64)), pa.array([texts[i] for i in at], pa.string())], names=["line", "more", "text"])

    return run


def first_near(texts: list[str], edits: int) -> list[int]:
    """Of different lines in order of place, the numbers of those that an earlier one is near to."""
    size, sketch, out = np.array([len(t) for t in texts]), Segments(texts).sketch, []
    for j in range(1, len(texts)):
        differ = np.bitwise_count(sketch[:j] ^ sketch[j])
        maybe = np.flatnonzero((differ <= 4 * edits) & (np.abs(size[:j] - size[j]) <= edits))
        # The first line and those of the closest sketches are tried first; one is enough.
        maybe = maybe[np.lexsort((maybe, np.where(maybe == 0, 0, differ[maybe])))]
        if any(within(texts[i], texts[j], edits) for i in maybe):
            out.append(j)
    return out


def _witness(edits: int):
    """(doc, no) of lines that an earlier one of their list is near to; rows are ordered by list and place."""

    def told(group: list[tuple[int, int, str]]) -> list[tuple[int, int]]:
        if len(group) < 2:
            return []
        group = [g for g, before in zip(group, [None, *group], strict=False) if before is None or g[:2] != before[:2]]
        return [group[j][:2] for j in first_near([g[2] for g in group], edits)]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key, group = None, []
        for batch in batches:
            found = []
            for segment, *row in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if segment != key:
                    found += told(group)
                    key, group = segment, []
                group.append(tuple(row))
            yield _places(found)
        yield _places(told(group))

    return run


def _places(found: list[tuple[int, int]]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array([d for d, _ in found], pa.int64()), pa.array([n for _, n in found], pa.int64())], names=["doc", "no"])


def _split(edits: int):
    """Entries by segments of what is left of each line without the shared segment; as they were (kind -1) where that is too short."""
    known = kinds(edits)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in parts(batches, 4, 2 << 20):
            segment, doc, no, kind, text, rest = (c.to_pylist() for c in batch.columns)
            role, left = np.array([known[k][0] for k in kind]), [_left(r, known[k], edits) for k, r in zip(kind, rest, strict=True)]
            stuck = np.array([len(x) for x in left]) - np.maximum(role, 0) <= edits
            go = np.flatnonzero(~stuck)
            cols: list[list] = [[], []]
            for lo in range(0, len(go), LINES):
                at = go[lo : lo + LINES]
                e = segment_entries([left[i] for i in at], at.astype(np.uint64), edits, role[at], np.array([segment[i] for i in at], np.int64).view(np.uint64))
                cols[0] += zip(e["segment"].view(np.int64).tolist(), e["line"].tolist(), e["kind"].tolist(), strict=True)
            cols[0] += [(segment[i], i, -1) for i in np.flatnonzero(stuck).tolist()]
            of = [i for _, i, _ in cols[0]]
            out = [pa.array([x[0] for x in cols[0]], pa.int64()), pa.array([doc[i] for i in of], pa.int64()), pa.array([no[i] for i in of], pa.int64()), pa.array([x[2] for x in cols[0]], pa.int32()), pa.array([text[i] for i in of], pa.string()), pa.array([left[i] for i in of], pa.string())]
            yield pa.RecordBatch.from_arrays(out, names=["segment", "doc", "no", "kind", "text", "rest"])

    return run


def near_lines(docs: DataFrame, first: DataFrame, edits: int = EDITS, limit: int = LIST, hot: int = HOT) -> DataFrame:
    """(doc, no) of lines that are first of their kind and have an earlier one within `edits` edits.

    docs is (doc_id, text); first is (line, more, doc, no), the first place of every distinct line.
    """
    buckets = bucket_count(docs)
    common = docs.sparkSession.sparkContext.broadcast(hot_segments(docs, edits, hot))
    members = gather(docs.mapInArrow(_deal_entries(buckets, edits, common), SCHEMA), ENTRY, _meet(edits, limit), "segment long, line long, kind int, long boolean")
    members = materialise(members, "line-members")
    lines = members.select("line")
    bits, size = bloom_of(lines, "line")
    texts = docs.mapInArrow(_wanted_lines(bits, size), "line long, more long, text string").groupBy("line", "more").agg(F.first("text").alias("text"))
    texts = texts.join(lines.distinct(), "line", "left_semi").join(first, ["line", "more"])
    work = members.join(texts, "line").select("segment", "doc", "no", "kind", "text", F.col("text").alias("rest"), "long")
    work = materialise(work, "line-lists")
    short, long, found = work.where("not long"), work.where("long").drop("long"), []
    while True:
        lists = short.select("segment", "doc", "no", "text").repartition("segment").sortWithinPartitions("segment", "doc", "no")
        found.append(lists.mapInArrow(_witness(edits), "doc long, no long"))
        if long.isEmpty():
            break
        work = materialise(long.mapInArrow(_split(edits), ITEM), "line-lists")
        many = materialise(work.where("kind >= 0").groupBy("segment").count().where(F.col("count") > limit).select("segment"), "line-long")
        short, long = work.join(many, "segment", "left_anti"), work.where("kind >= 0").join(many, "segment", "left_semi")
    out = found[0]
    for more in found[1:]:
        out = out.unionByName(more)
    return out.distinct()


def line_marks(docs: DataFrame, edits: int = EDITS, limit: int = LIST, hot: int = HOT) -> DataFrame:
    """(doc, exact, near): the numbers of each document's lines to remove, by reason."""
    buckets = bucket_count(docs)
    places = gather(docs.mapInArrow(_deal_places(buckets), SCHEMA), PLACE, _judge_places, "line long, more long, doc long, no long, exact boolean")
    places = materialise(places, "line-places")
    near = near_lines(docs, places.where("not exact").drop("exact"), edits, limit, hot)
    marks = places.where("exact").select("doc", "no", "exact").unionByName(near.withColumn("exact", F.lit(False)))
    return materialise(marks.groupBy("doc").agg(F.collect_set(F.when(F.col("exact"), F.col("no"))).alias("exact"), F.collect_set(F.when(~F.col("exact"), F.col("no"))).alias("near")), "line-marks")


def _zip(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The text column (second) compressed, as it is to be shuffled."""
    pack = zstandard.ZstdCompressor(level=3)
    for batch in parts(batches):
        z = [None if t is None else pack.compress(t.encode("utf-8", "surrogatepass")) for t in batch.column(1).to_pylist()]
        yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(z, pa.binary()), *batch.columns[2:]], names=batch.schema.names)


def _apply(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(key, z, exact, near, ...) to (key, text, n_lines, n_exact, n_near, ...)."""
    unzip = zstandard.ZstdDecompressor()
    for batch in parts(batches, limit=2 << 20):
        texts, lines, exact, near = [], [], [], []
        for z, e, n in zip(*(batch.column(i).to_pylist() for i in (1, 2, 3)), strict=True):
            whole = (unzip.decompress(z).decode("utf-8", "surrogatepass") if z else "").split("\n")
            gone = {*(e or ()), *(n or ())}
            texts.append("\n".join(x for i, x in enumerate(whole) if i not in gone))
            lines.append(len(whole))
            exact.append(len(e or ()))
            near.append(len(n or ()))
        cols = [batch.column(0), pa.array(texts, pa.string()), *(pa.array(x, pa.int64()) for x in (lines, exact, near)), *batch.columns[4:]]
        yield pa.RecordBatch.from_arrays(cols, names=["key", "text", "n_lines", "n_exact", "n_near", *batch.schema.names[4:]])


def dedup_lines(df: DataFrame, edits: int = EDITS, id_col: str = "doc_id", text_col: str = "text", counts: tuple[str, str, str] = ("n_lines", "n_exact", "n_near")) -> DataFrame:
    """All columns of `df`, its text without the lines that go, and the numbers of lines, of exact and of near repeats.

    counts: the names of these numbers, which `df` must not have. A null text comes out empty.
    """
    if clash := set(counts) & set(df.columns):
        raise ValueError(f"columns {sorted(clash)} are there already; name the counts otherwise")
    ship_package(df.sparkSession)
    marks = line_marks(keyed_text(df, id_col, text_col), edits)
    others = [c for c in df.columns if c != text_col]
    # Names of ours can't clash: the columns that pass through are numbered.
    through = df.select(F.coalesce(F.col(id_col).cast("long"), F.lit(NULL_ID)).alias("key"), F.col(text_col).alias("z"), *[F.col(f"`{c}`").alias(f"c{i}") for i, c in enumerate(others)])
    types = {f"c{i}": df.schema[c].dataType.simpleString() for i, c in enumerate(others)}
    listed = "".join(f", {k} {v}" for k, v in types.items())
    zipped = through.mapInArrow(_zip, f"key long, z binary{listed}")
    # Marks grow with the documents, so they aren't broadcast even where they would fit.
    joined = zipped.join(marks.withColumnRenamed("doc", "key").hint("merge"), "key", "left").select("key", "z", "exact", "near", *types)
    out = joined.mapInArrow(_apply, f"key long, text string, n_lines long, n_exact long, n_near long{listed}")
    back = [F.col("text").alias(c) if c == text_col else F.col(f"c{others.index(c)}").alias(c) for c in df.columns]
    return out.select(*back, *[F.col(c).alias(name) for c, name in zip(("n_lines", "n_exact", "n_near"), counts, strict=True)])


def line_report(df: DataFrame, edits: int = EDITS, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_lines, n_removed, n_near, kept_sha256."""
    out = dedup_lines(keyed_text(df, id_col, text_col), edits)
    return out.select("doc_id", "n_lines", (F.col("n_exact") + F.col("n_near")).alias("n_removed"), "n_near", F.sha2(F.col("text"), 256).alias("kept_sha256"))
