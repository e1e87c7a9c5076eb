"""N-gram Jaccard join: grouped prefixes over sets of five-word shingles, similarity .8 or more.

1. Sets are cut from all texts once. Screening, over all documents: two linked sets of n <= m shingles share at least .05 n of
   the least .25 n (and a bit) by hash of each. A document goes on only if so many of its least
   shingles are in other documents of a size within reach. Equal sets are one from here on.
2. Shingles are ordered by frequency class, the rarest first, then by hash; the classes come
   from a sketch of fixed size, and any order is right. With the shortest prefix that must
   share a shingle with every linked set, sets of one size and one prefix collapse to a group.
3. In each shingle's list of groups, all are first compared with the one of fewest rare
   shingles. What that links is one component. Then every pair of groups of a list that isn't
   in one component and that sizes and prefix positions allow is expanded to its members of
   different components, and these are compared. So a group of copies costs about its size,
   and no pair of different components is left out.

Sets are compared whole, as 64-bit hashes.

Defined results: null or empty text has no shingles and is its own component; rows that repeat
an id with the same text are one document, and each gets its result; a null id counts as
one document with the least id, and comes out null; an empty table gives an empty result.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .bitset import bloom_of, in_bloom
from .common import keyed_text, materialise, parts
from .components import connected_components
from .packed import SCHEMA, bucket_count

WORDS = 5
PERCENT = 80
SKETCH = 1 << 22
NULL_ID = -(1 << 63)
CACHE = 200_000
_LOWER = bytes(b + 32 if 65 <= b <= 90 else b for b in range(256))
_U = np.uint64
_CLASS = np.log(1.05)
_REACH = 5  # classes that lie within a factor of 1 / .8, rounded up


def _mix(h: np.ndarray) -> np.ndarray:
    h = (h ^ (h >> _U(30))) * _U(0xBF58476D1CE4E5B9)
    h = (h ^ (h >> _U(27))) * _U(0x94D049BB133111EB)
    return h ^ (h >> _U(31))


class _Words(dict):
    def __missing__(self, word: bytes) -> int:
        h = int.from_bytes(hashlib.blake2b(word, digest_size=8).digest(), "little")
        if len(self) >= CACHE:
            self.clear()
        if len(word) <= 64:
            self[word] = h
        return h


_WORDS = _Words()


def shingles(text: str, words: int = WORDS) -> np.ndarray:
    """The distinct shingles of a text as ascending 64-bit hashes."""
    get = _WORDS.__getitem__
    h = np.array([get(w) for w in text.encode("utf-8", "surrogatepass").translate(_LOWER).split()], np.uint64)
    if not len(h):
        return h
    n = max(1, len(h) - words + 1)
    out = np.zeros(n, np.uint64)
    for i in range(min(words, len(h))):
        out = out * _U(0x9E3779B97F4A7C15) + h[i : i + n]
    return np.unique(_mix(out + _U(min(words, len(h)))))


def _ceil(n: int, percent: int) -> int:
    return -(-n * percent // 100)


def _docs(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[list[int], list[str]]]:
    for part in parts(batches):
        yield [NULL_ID if i is None else i for i in part.column(0).to_pylist()], part.column(1).to_pylist()
    _WORDS.clear()


CUT = "bucket int, payload binary, doc long, size int, count long, n long, one long, two long"


def _cut(buckets: int, words: int, percent: int):
    """Every set once: size and fingerprint of each, as rows (doc, n, one, two), and for the screening its least shingles.

    These are dealt by shingle: one record for each shingle and size class of a batch. What a
    batch knows by itself (documents that share a shingle and a class) goes as counts.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for ids, texts in _docs(batches):
            token, doc, size = [np.zeros(0, np.uint64)], [np.zeros(0, np.int64)], [np.zeros(0, np.uint16)]
            sizes, prints = [], []
            for i, text in zip(ids, texts, strict=True):
                s = shingles(text, words)
                n = len(s)
                sizes.append(n)
                prints.append(hashlib.blake2b(s.tobytes(), digest_size=16).digest())
                s = s[: n - _ceil(n, percent) + _ceil(n, 5)]
                token.append(s)
                doc.append(np.full(len(s), i, np.int64))
                size.append(np.full(len(s), int(np.log(max(1, n)) / _CLASS), np.uint16))
            both = np.frombuffer(b"".join(prints), "<i8").reshape(-1, 2)
            yield _rows(doc=np.array(ids, np.int64), n=np.array(sizes, np.int64), one=both[:, 0].copy(), two=both[:, 1].copy())
            # The least shingles are low hashes; mixed again, they spread over all buckets.
            token, doc, size = _mix(np.concatenate(token) + _U(1)), np.concatenate(doc), np.concatenate(size)
            if not len(token):
                continue
            order = np.lexsort((doc, size, token))
            token, doc, size = token[order], doc[order], size[order]
            new = np.append(True, (token[1:] != token[:-1]) | (size[1:] != size[:-1]))
            start = np.flatnonzero(new)
            count = np.diff(np.append(start, len(token)))
            several = doc[start] != doc[start + count - 1]
            yield from _deal_planes(token[start], doc[start], size[start], several, buckets)
            known = np.repeat(several, count)
            yield from _told(doc[known], size[known])

    return run


def _deal_planes(token, doc, size, several, buckets: int) -> Iterator[pa.RecordBatch]:
    """Payloads of one plane for each field, so that equal high bytes lie together and shrink.

    The last plane has `several` in its lowest bit, and above it what of the size class goes beyond a byte.
    """
    to = (token >> _U(40)) * _U(buckets) >> _U(24)
    cuts = np.append(np.flatnonzero(np.append(True, to[1:] != to[:-1])), len(to))
    short = token << _U(8) >> _U(16)
    planes = ((short >> _U(32)).astype("<u2"), short.astype("<u4"), doc.view(np.uint64).astype("<u4"), (doc.view(np.uint64) >> _U(32)).astype("<u4"), size.astype(np.uint8), (size >> 8 << 1 | several).astype(np.uint8))
    payload = [b"".join(p[a:b].tobytes() for p in planes) for a, b in zip(cuts[:-1], cuts[1:], strict=True)]
    yield _rows(bucket=to[cuts[:-1]].astype(np.int32), payload=payload)


def _rows(**columns) -> pa.RecordBatch:
    """A batch of CUT, null where no values are given."""
    count = len(next(iter(columns.values())))
    kinds = {"bucket": pa.int32(), "payload": pa.binary(), "doc": pa.int64(), "size": pa.int32(), "count": pa.int64(), "n": pa.int64(), "one": pa.int64(), "two": pa.int64()}
    return pa.RecordBatch.from_arrays([pa.array(columns[c], k) if c in columns else pa.nulls(count, k) for c, k in kinds.items()], names=list(kinds))


def _told(doc: np.ndarray, size: np.ndarray) -> Iterator[pa.RecordBatch]:
    """Counts by document, as rows that belong to a bucket of their document."""
    if len(doc):
        ids, at, count = np.unique(doc, return_index=True, return_counts=True)
        yield _rows(bucket=(_mix(ids.view(np.uint64)) >> _U(40)).astype(np.int32), doc=ids, size=size[at].astype(np.int32), count=count.astype(np.int64))


def _planes(payloads: list[bytes]) -> tuple[np.ndarray, ...]:
    parts = []
    for p in payloads:
        n, at, got = len(p) // 16, 0, []
        for kind in ("<u2", "<u4", "<u4", "<u4", "u1", "u1"):
            got.append(np.frombuffer(p, kind, n, at))
            at += n * np.dtype(kind).itemsize
        parts.append(got)
    a, b, c, d, size, rest = (np.concatenate(x) for x in zip(*parts, strict=True))
    return a.astype(np.uint64) << _U(32) | b, (c.astype(np.uint64) | d.astype(np.uint64) << _U(32)).view(np.int64), size.astype(np.uint16) | rest.astype(np.uint16) >> 1 << 8, rest & 1


def _judge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(doc, size, count): shingles of a document that another one in reach has too."""

    def answer(payloads: list[bytes]) -> Iterator[pa.RecordBatch]:
        token, doc, size, several = _planes(payloads)
        order = np.lexsort((doc, size, token))
        token, doc, size, several = token[order], doc[order], size[order].astype(np.int32), several[order]
        # The nearest class on either side decides, so its documents are all that must be looked at.
        pair = (token[1:] == token[:-1]) & (size[1:] - size[:-1] <= _REACH) & ((doc[1:] != doc[:-1]) | (several[1:] | several[:-1]).astype(bool))
        met = (np.append(pair, False) | np.append(False, pair)) & (several == 0)
        if met.any():
            ids, at, count = np.unique(doc[met], return_index=True, return_counts=True)
            yield pa.RecordBatch.from_arrays([pa.array(ids), pa.array(size[met][at]), pa.array(count.astype(np.int64))], names=["doc", "size", "count"])

    bucket, held = None, []
    for batch in batches:
        told = batch.filter(batch.column(2).is_valid())
        if told.num_rows:
            yield told.select(["doc", "size", "count"])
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


def _zip_wanted(bits, size: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        pack = zstandard.ZstdCompressor(level=3)
        for ids, texts in _docs(batches):
            at = np.flatnonzero(in_bloom(bits.value, size, np.array(ids, np.int64)))
            yield pa.RecordBatch.from_arrays([pa.array([ids[i] for i in at], pa.int64()), pa.array([pack.compress(texts[i].encode("utf-8", "surrogatepass")) for i in at], pa.binary())], names=["doc", "z"])

    return run


def _sets(words: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        unzip = zstandard.ZstdDecompressor()
        for batch in parts(batches, limit=2 << 20):
            sets = [shingles(unzip.decompress(z).decode("utf-8", "surrogatepass"), words).tobytes() for z in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(sets, pa.binary())], names=["doc", "tokens"])

    return run


def frequency_sketch(sets: DataFrame, cells: int = SKETCH) -> bytes:
    """One byte for each of `cells` hash cells: the frequency class of its shingles. The size is fixed."""
    block = 1 << 14

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = np.zeros(cells, np.int64)
        for batch in batches:
            tokens = np.frombuffer(b"".join(batch.column(0).to_pylist()), "<u8")
            held += np.bincount((tokens % _U(cells)).astype(np.int64), minlength=cells)
        blocks = held.reshape(-1, block)
        some = np.flatnonzero(blocks.any(axis=1))
        yield pa.RecordBatch.from_arrays([pa.array(some.astype(np.int32)), pa.array([blocks[i].astype("<u4").tobytes() for i in some], pa.binary())], names=["bucket", "payload"])

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[int, np.ndarray] = {}
        for batch in batches:
            for b, x in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                held[b] = held.get(b, 0) + np.frombuffer(x, "<u4").astype(np.int64)
        if held:
            classes = [np.maximum(0, np.log2(np.maximum(1, x)) - 3).astype(np.uint8).tobytes() for x in held.values()]
            yield pa.RecordBatch.from_arrays([pa.array(list(held), pa.int32()), pa.array(classes, pa.binary())], names=["bucket", "payload"])

    out = np.zeros((cells // block, block), np.uint8)
    for row in sets.select("tokens").mapInArrow(count, SCHEMA).repartition("bucket").mapInArrow(add, SCHEMA).collect():
        out[row.bucket] = np.frombuffer(row.payload, np.uint8)
    return out.tobytes()


def _prefixes(shared, percent: int):
    """(doc, n, rare, print, prefix): the rarest shingles, so many that linked sets share one."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        classes = np.frombuffer(shared.value, np.uint8)
        for batch in parts(batches):
            out: list[list] = [[], [], [], []]
            for raw in batch.column(1).to_pylist():
                tokens = np.frombuffer(raw, "<u8")
                level = classes[(tokens % _U(len(classes))).astype(np.int64)]
                n = len(tokens)
                prefix = tokens[np.lexsort((tokens, level))][: n - _ceil(n, percent) + 1].view(np.int64)
                for x, v in zip(out, (n, int((level == 0).sum()), int.from_bytes(hashlib.blake2b(prefix.tobytes(), digest_size=8).digest(), "little", signed=True), prefix), strict=True):
                    x.append(v)
            yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(x, pa.int64()) for x in out[:3]), pa.array(out[3], pa.list_(pa.int64()))], names=["doc", "n", "rare", "print", "prefix"])

    return run


def _linked(percent: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in parts(batches, 2):
            keep = []
            for x, y in zip(batch.column(2).to_pylist(), batch.column(3).to_pylist(), strict=True):
                a, b = np.frombuffer(x, "<u8"), np.frombuffer(y, "<u8")
                both = len(np.intersect1d(a, b, assume_unique=True))
                keep.append(100 * both >= percent * (len(a) + len(b) - both))
            yield batch.filter(pa.array(keep, pa.bool_())).select(["a", "b"])

    return run


def _compare(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    left = sets.select(F.col("doc").alias("a"), F.col("tokens").alias("x"))
    right = sets.select(F.col("doc").alias("b"), F.col("tokens").alias("y"))
    return pairs.join(left, "a").join(right, "b").select("a", "b", "x", "y").mapInArrow(_linked(percent), "a long, b long")


def _allowed(percent: int):
    """Whether sizes and the places of a shared prefix shingle (from 0) leave room for a link."""
    n, m = F.col("n"), F.col("m")
    most = F.lit(1) + F.least(n - F.col("at") - 1, m - F.col("bt") - 1)
    need = F.ceil((n + m) * percent / (100 + percent) - 1e-9)
    return (F.least(n, m) * 100 >= F.greatest(n, m) * percent) & (most >= need)


def prints_of(cut: DataFrame) -> DataFrame:
    """(doc, n, one, two): size and fingerprint of each document's set."""
    return cut.where("n is not null").select("doc", "n", "one", "two")


def candidate_links(docs: DataFrame, cut: DataFrame, words: int = WORDS, percent: int = PERCENT) -> DataFrame:
    """(a, b): links that connect what is linked; cut is the table that `_cut` makes of docs. Of equal sets the least id stands for all."""
    spark = docs.sparkSession
    prints = prints_of(cut)
    screened = cut.where("bucket is not null").select("bucket", "payload", "doc", "size", "count")
    counts = screened.repartition("bucket").sortWithinPartitions("bucket").mapInArrow(_judge, "doc long, size int, count long")
    enough = F.greatest(F.lit(1.0), F.floor(F.lit(0.05 * percent / 100) * F.pow(F.lit(1.05), F.col("size")) - 1e-9))
    flagged = counts.groupBy("doc").agg(F.sum("count").alias("count"), F.max("size").alias("size")).where(F.col("count") >= enough).select("doc")
    reps = prints.where("n > 0").groupBy("one", "two", "n").agg(F.min("doc").alias("doc")).select("doc")
    chosen = materialise(flagged.join(reps, "doc", "left_semi"), "chosen")
    bits, size = bloom_of(chosen, "doc")
    zipped = docs.mapInArrow(_zip_wanted(bits, size), "doc long, z binary").dropDuplicates(["doc"])
    sets = materialise(zipped.join(chosen, "doc", "left_semi").mapInArrow(_sets(words), "doc long, tokens binary"), "sets")

    classes = spark.sparkContext.broadcast(frequency_sketch(sets))
    prefixes = materialise(sets.mapInArrow(_prefixes(classes, percent), "doc long, n long, rare long, print long, prefix array<long>"), "prefixes")
    heads = prefixes.groupBy("n", "print").agg(F.min(F.struct("rare", "doc")).alias("head"), F.count("*").alias("members"))
    heads = materialise(heads.select(F.col("n").alias("hn"), F.col("print").alias("hp"), F.col("head.doc").alias("head"), "members"), "heads")
    grouped = materialise(prefixes.join(heads, (F.col("n") == F.col("hn")) & (F.col("print") == F.col("hp"))).select("doc", "head", "members", "n", "rare", "prefix"), "grouped")
    lists = grouped.where("doc = head").select("head", "n", "rare", F.posexplode("prefix").alias("at", "token"))

    first = lists.groupBy("token").agg(F.min(F.struct("rare", "head", "n", "at")).alias("p"), F.count("*").alias("long")).where("long > 1")
    first = materialise(first.select("token", F.col("p.head").alias("pivot"), F.col("p.n").alias("m"), F.col("p.at").alias("bt")), "pivots")
    near = lists.join(first, "token").where((F.col("head") != F.col("pivot")) & _allowed(percent)).select(F.least("head", "pivot").alias("a"), F.greatest("head", "pivot").alias("b"))
    inside = grouped.where("members > 1 and doc <> head").select(F.least("head", "doc").alias("a"), F.greatest("head", "doc").alias("b"))
    tried = materialise(near.unionByName(inside).distinct(), "tried")
    links = materialise(_compare(tried, sets, percent), "links")
    labels = connected_components(links)

    known = materialise(grouped.join(labels, F.col("doc") == F.col("node"), "left").select("doc", "head", "members", "n", "rare", F.coalesce("label", "doc").alias("label")), "known")
    spans = known.groupBy("head").agg(F.min("label").alias("low"), F.max("label").alias("high"))
    open_lists = lists.join(spans, "head")
    mixed = open_lists.groupBy("token").agg(F.min("low").alias("l"), F.max("high").alias("h")).where("l <> h").select("token")
    open_lists = materialise(open_lists.join(mixed, "token", "left_semi"), "open-lists")
    other = open_lists.select("token", F.col("head").alias("other"), F.col("n").alias("m"), F.col("at").alias("bt"), F.col("low").alias("olow"), F.col("high").alias("ohigh"))
    settled = (F.col("low") == F.col("high")) & (F.col("olow") == F.col("ohigh")) & (F.col("low") == F.col("olow"))
    group_pairs = open_lists.join(other, "token").where((F.col("head") < F.col("other")) & ~settled & _allowed(percent)).select("head", "other").distinct()
    within = spans.where("low <> high").select("head", F.col("head").alias("other"))
    group_pairs = materialise(group_pairs.unionByName(within), "group-pairs")
    mine = known.select("head", F.col("doc").alias("a"), F.col("label").alias("la"))
    yours = known.select(F.col("head").alias("other"), F.col("doc").alias("b"), F.col("label").alias("lb"))
    rest = group_pairs.join(mine, "head").join(yours, "other").where("la <> lb").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()
    rest = materialise(rest.join(tried, ["a", "b"], "left_anti"), "rest")
    return links.unionByName(_compare(rest, sets, percent))


def jaccard_components(df: DataFrame, words: int = WORDS, percent: int = PERCENT, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_shingles, component_id."""
    docs = keyed_text(df, id_col, text_col)
    cut = materialise(docs.mapInArrow(_cut(bucket_count(docs), words, percent), CUT), "sets-cut")
    prints = prints_of(cut)
    labels = connected_components(candidate_links(docs, cut, words, percent))
    reps = prints.where("n > 0").groupBy("one", "two", "n").agg(F.min("doc").alias("rep"))
    reps = reps.join(labels, F.col("rep") == F.col("node"), "left").select(F.col("one").alias("r1"), F.col("two").alias("r2"), F.col("n").alias("rn"), F.coalesce("label", "rep").alias("component"))
    reps = materialise(reps, "components")
    out = prints.join(reps, (F.col("one") == F.col("r1")) & (F.col("two") == F.col("r2")) & (F.col("n") == F.col("rn")), "left")
    real = lambda c: F.when(c != NULL_ID, c)
    return out.select(real(F.col("doc")).alias("doc_id"), F.col("n").alias("n_shingles"), real(F.coalesce("component", "doc")).alias("component_id"))


def keep_one(df: DataFrame, words: int = WORDS, percent: int = PERCENT, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows of `df` whose id is that of their component."""
    found = jaccard_components(df, words, percent, id_col, text_col)
    kept = found.where(F.col("doc_id").eqNullSafe(F.col("component_id"))).select(F.coalesce("doc_id", F.lit(NULL_ID)).alias("kept")).distinct()
    # Names of ours can't clash: the columns that pass through are numbered.
    through = df.select(F.coalesce(F.col(id_col).cast("long"), F.lit(NULL_ID)).alias("kept"), *[F.col(f"`{c}`").alias(f"c{i}") for i, c in enumerate(df.columns)])
    return through.join(kept, "kept", "left_semi").select(*[F.col(f"c{i}").alias(c) for i, c in enumerate(df.columns)])
