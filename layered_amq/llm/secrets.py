"""Secret scans with DataFrame functions only.

Three base patterns are found leftmost and without overlap. Further, runs of token characters
are judged by two character Markov models, one of random strings and one of ordinary
identifiers: a run whose mean log-likelihood ratio per step is at least `threshold` is a span
of kind `random`, unless it overlaps a base span.

Both models are trained from labelled samples (sample string, label int: 1 random, 0 ordinary).
The default sample is digests in several alphabets, and in the form of UUIDs, for 1, and for 0 the words, and pairs of
words joined as identifiers, of about `SAMPLE_DOCS` documents (a fixed share by a hash of the
id) that no base pattern hits.

Offsets are in code points, ends exclusive. Defined results: null or empty text has no spans;
repeated rows give repeated results; an empty table gives an empty result.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import keyed_text, share_of

# The base patterns, and the least length of what counts.
ASSIGN = r"""((?i:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
ACCESS = r"AKIA[A-Z0-9]+"
HEX = r"[0-9a-f]+"
ASSIGN_LEAST, ACCESS_LEAST, HEX_LEAST = 8, 16, 32

#: Runs judged by the models.
RUN_LEAST = 20
RUN = rf"[A-Za-z0-9+/_-]{{{RUN_LEAST},}}"
#: By recall for each alphabet: see README.
THRESHOLD = 0.9
SAMPLE_DOCS = 2_000
SAMPLE_RANDOM = 4_000
#: Characters beyond these share one class, number 0.
ALPHABET = "abcdefghijklmnopqrstuvwxyzABCDEFGHIJKLMNOPQRSTUVWXYZ0123456789+/_-"
SIZE = len(ALPHABET) + 1
KINDS = ("assign", "access", "hex", "random")
CHUNK = 64


def _let(value: Column, use) -> Column:
    """use(value), the value evaluated once: inside a function of each array element it would be evaluated for each."""
    return F.transform(F.array(value), use)[0]


def _chunked(items: Column) -> Column:
    """An array that isn't empty, in arrays of CHUNK."""
    return F.transform(F.sequence(F.lit(0), F.floor((F.size(items) - 1) / CHUNK).cast("int")), lambda k: F.slice(items, k * CHUNK + 1, CHUNK))


def _matches(text: str, pattern: str, hint: str | None = None) -> Column:
    """array<struct<start, end, found>> of a pattern's matches, by what lies between them.

    hint: a cheaper pattern without which there is no match. Offsets are summed chunk by chunk: an array that grows
    match by match is copied for each.
    """
    quoted = pattern.replace("\\", "\\\\").replace("'", "\\'")
    none = F.expr("cast(array() as array<struct<start:int,end:int,found:string>>)")
    width = lambda g: g["gap"] + F.length(g["found"])

    def place(chunk: Column, at: Column) -> Column:
        return F.aggregate(
            chunk,
            F.struct(at.alias("at"), none.alias("spans")),
            lambda acc, g: F.struct(
                (acc["at"] + width(g)).alias("at"),
                F.concat(acc["spans"], F.array(F.struct((acc["at"] + g["gap"]).alias("start"), (acc["at"] + width(g)).alias("end"), g["found"].alias("found")))).alias("spans"),
            ),
            lambda acc: acc["spans"],
        )

    def placed(chunks: Column) -> Column:
        widths = F.transform(chunks, lambda c: F.aggregate(c, F.lit(0), lambda acc, g: acc + width(g)))
        begins = F.aggregate(widths, F.struct(F.lit(0).alias("at"), F.expr("cast(array() as array<int>)").alias("all")), lambda acc, w: F.struct((acc["at"] + w).alias("at"), F.concat(acc["all"], F.array(acc["at"])).alias("all")), lambda acc: acc["all"])
        return F.flatten(F.zip_with(chunks, begins, place))

    pairs = F.struct(F.expr(f"regexp_extract_all({text}, '{quoted}', 0)").alias("found"), F.expr(f"split({text}, '{quoted}', -1)").alias("between"))
    gaps = _let(pairs, lambda p: F.zip_with(F.slice(p["between"], 1, F.size(p["found"])), p["found"], lambda a, b: F.struct(F.length(a).alias("gap"), b.alias("found"))))
    spans = _let(gaps, lambda g: F.when(F.size(g) > 0, _let(_chunked(g), placed)).otherwise(none))
    return F.when(F.col(text).rlike(hint or pattern), spans).otherwise(none)


def base_spans(df: DataFrame, text: str = "text") -> DataFrame:
    """Adds assign, access and hex: arrays of (start, end, found).

    A hexadecimal or access run is a maximal run of its characters, so asking for the least
    length in the pattern finds the same ones; an assignment that fails does use up its text,
    so its length is tested afterwards.
    """
    hint = r"""(?i:password|passwd|secret|token|api_?key)["']?\x20*[:=]"""
    return df.withColumns({
        "assign": F.filter(_matches(text, ASSIGN, hint), lambda m: F.length(F.regexp_extract(m["found"], ASSIGN, 2)) >= ASSIGN_LEAST),
        "access": _matches(text, rf"AKIA[A-Z0-9]{{{ACCESS_LEAST - 4},}}"),
        "hex": _matches(text, rf"[0-9a-f]{{{HEX_LEAST},}}"),
    })


def steps(word: Column) -> Column:
    """Table indexes (from 0) of a string's adjacent character pairs."""
    codes = F.transform(F.split(word, ""), lambda c: F.instr(F.lit(ALPHABET), c))
    n = F.length(word) - 1
    pairs = F.zip_with(F.slice(codes, F.lit(1), n), F.slice(codes, F.lit(2), n), lambda a, b: a * SIZE + b)
    return F.when(n > 0, pairs).otherwise(F.expr("cast(array() as array<int>)"))


def default_sample(docs: DataFrame, sample_docs: int = SAMPLE_DOCS, sample_random: int = SAMPLE_RANDOM) -> DataFrame:
    """(sample, label): random strings from digests, and words of a bounded number of documents."""
    spark = docs.sparkSession
    digest = F.sha2(F.concat(F.lit("sample-"), F.col("id").cast("string")), 256)
    parted = F.concat_ws("-", *[F.substring(digest, at, n) for at, n in ((1, 8), (9, 4), (13, 4), (17, 4), (21, 12))])
    random = spark.range(sample_random).select(
        F.explode(F.array(
            F.substring(digest, 1, 40),
            F.upper(F.conv(F.substring(digest, 1, 15), 16, 36)),
            F.conv(F.substring(digest, 16, 15), 16, 36),
            F.translate(F.base64(F.unhex(digest)), "=\r\n", ""),
            F.upper(F.substring(digest, 1, 40)),
            parted,
            F.upper(parted),
        )).alias("sample"), F.lit(1).alias("label"),
    )
    below, numbers = share_of(docs.count(), sample_docs)
    chosen = base_spans(docs.where(F.pmod(F.xxhash64("doc_id"), F.lit(numbers)) < below)).where((F.size("assign") == 0) & (F.size("access") == 0) & (F.size("hex") == 0))
    found = chosen.select(F.regexp_extract_all("text", F.lit(r"[A-Za-z0-9+/_-]{2,}"), 0).alias("w"))
    nxt = F.slice(F.col("w"), F.lit(2), F.greatest(F.size("w") - 1, F.lit(0)))
    both = F.slice(F.col("w"), F.lit(1), F.size(nxt))
    forms = [F.col("w"), F.zip_with(both, nxt, lambda a, b: F.concat(F.lower(a), F.initcap(b))), F.zip_with(both, nxt, lambda a, b: F.concat(a, F.lit("_"), b)), F.zip_with(both, nxt, lambda a, b: F.upper(F.concat(a, F.lit("_"), b)))]
    words = found.select(F.explode(F.concat(*forms)).alias("sample"), F.lit(0).alias("label"))
    return random.unionByName(words.select("sample", "label"))


def train(sample: DataFrame) -> list[float]:
    """Log-likelihood ratio of each character pair, add-half smoothed: SIZE * SIZE values.

    A step to the same character is no sign of a random string (rules and padding are made of
    them), so it counts 0 at most. What reaches the driver is at most two counts for each pair
    of the fixed alphabet.
    """
    counts = sample.select("label", F.explode(steps(F.col("sample"))).alias("step")).groupBy("label", "step").count().collect()
    table = [[0.5] * (SIZE * SIZE) for _ in range(2)]
    for row in counts:
        table[row.label][row.step] += row["count"]
    rates = []
    for t in table:
        rows = [sum(t[i * SIZE : (i + 1) * SIZE]) for i in range(SIZE)]
        rates.append([math.log(v / rows[i // SIZE]) for i, v in enumerate(t)])
    return [min(0.0, round(a - b, 6)) if i % (SIZE + 1) == 0 else round(a - b, 6) for i, (a, b) in enumerate(zip(rates[1], rates[0], strict=True))]


def ratio(word: Column, table: list[float]) -> Column:
    """Mean log-likelihood ratio a step of a string: above 0, random is likelier."""
    values = F.split(F.lit(",".join(map(str, table))), ",").cast("array<double>")
    total = F.aggregate(steps(word), F.lit(0.0), lambda acc, k: acc + F.element_at(values, k + 1))
    return total / F.greatest(F.length(word) - 1, F.lit(1))


def mark_spans(docs: DataFrame, table: list[float], threshold: float = THRESHOLD) -> DataFrame:
    """Adds one array of (start, end, found) for each kind to a frame with a text column that has no nulls."""
    docs = base_spans(docs).withColumn("runs", _matches("text", RUN))
    place = lambda m: F.struct(m["start"].alias("start"), m["end"].alias("end"))
    base = F.array_sort(F.transform(F.concat("assign", "access", "hex"), place))
    meets = lambda r, b: (b["start"] < r["end"]) & (r["start"] < b["end"])

    def clear(both: Column) -> Column:
        """Runs that no base span meets: only chunks of base spans whose range a run meets are looked through."""
        ranged = F.transform(_chunked(both["base"]), lambda c: F.struct(F.array_min(F.transform(c, lambda m: m["start"])).alias("start"), F.array_max(F.transform(c, lambda m: m["end"])).alias("end"), c.alias("spans")))
        return _let(F.struct(ranged.alias("ranges"), both["runs"].alias("runs")), lambda x: F.filter(x["runs"], lambda r: ~F.exists(x["ranges"], lambda c: meets(r, c) & F.exists(c["spans"], lambda b: meets(r, b)))))

    runs = _let(F.struct(base.alias("base"), F.col("runs").alias("runs")), lambda both: F.when(F.size(both["base"]) == 0, both["runs"]).when(F.size(both["runs"]) == 0, both["runs"]).otherwise(clear(both)))
    return docs.withColumn("random", F.filter(runs, lambda r: ratio(r["found"], table) >= threshold)).drop("runs")


def secret_spans(df: DataFrame, table: list[float], threshold: float = THRESHOLD, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, text, and the spans of each kind: assign, access, hex, random."""
    return mark_spans(keyed_text(df, id_col, text_col), table, threshold)


def _listed(*kinds: str) -> Column:
    """kind:start:end by start, then kind as listed, comma-joined."""
    def tagged(rank: int, kind: str) -> Column:
        return F.transform(kind, lambda m: F.struct(m["start"].alias("start"), F.lit(rank).alias("rank"), m["end"].alias("end"), F.lit(kind).alias("kind")))

    all_spans = F.concat(*[tagged(i, k) for i, k in enumerate(kinds)])
    return F.concat_ws(",", F.transform(F.array_sort(all_spans), lambda m: F.concat_ws(":", m["kind"], m["start"].cast("string"), m["end"].cast("string"))))


def secret_report(df: DataFrame, table: list[float], threshold: float = THRESHOLD, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_assign, n_access, n_hex, n_random, base_sha256, spans."""
    found = secret_spans(df, table, threshold, id_col, text_col)
    return found.select(
        "doc_id",
        *[F.size(k).cast("long").alias(f"n_{k}") for k in KINDS],
        F.sha2(_listed("assign", "access", "hex"), 256).alias("base_sha256"),
        _listed(*KINDS).alias("spans"),
    )


def redact_column(df: DataFrame, table: list[float], threshold: float = THRESHOLD, mark: str = "[secret]", text_col: str = "text") -> DataFrame:
    """All columns of `df`, each span of its text replaced by `mark`; spans that touch become one.

    A null text comes out empty. A count of characters in `n_chars` follows the text.
    """
    others = [c for c in df.columns if c != text_col]
    through = df.select(F.coalesce(F.col(text_col), F.lit("")).alias("text"), *[F.col(f"`{c}`").alias(f"c{i}") for i, c in enumerate(others)])
    found = mark_spans(through, table, threshold)
    spans = F.array_sort(F.concat(*[F.transform(k, lambda m: F.struct(m["start"].alias("start"), m["end"].alias("end"))) for k in KINDS]))
    cut = F.aggregate(
        F.col("all"),
        F.struct(F.lit(0).alias("at"), F.lit("").alias("out")),
        lambda acc, m: F.struct(
            F.greatest(acc["at"], m["end"]).alias("at"),
            F.when((m["start"] > acc["at"]) | (F.length(acc["out"]) == 0), F.concat(acc["out"], F.substring(F.col("text"), acc["at"] + 1, m["start"] - acc["at"]), F.lit(mark))).otherwise(acc["out"]).alias("out"),
        ),
        lambda acc: F.concat(acc["out"], F.substring(F.col("text"), acc["at"] + 1, F.length("text"))),
    )
    out = found.withColumn("all", spans).withColumn("new", F.when(F.size("all") > 0, cut).otherwise(F.col("text")))
    if "n_chars" in others:
        at = f"c{others.index('n_chars')}"
        out = out.withColumn(at, F.when(F.size("all") > 0, F.length("new").cast(df.schema["n_chars"].dataType)).otherwise(F.col(at)))
    return out.select(*[F.col("new").alias(c) if c == text_col else F.col(f"c{others.index(c)}").alias(c) for c in df.columns])
