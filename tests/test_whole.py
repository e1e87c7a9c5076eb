"""Queries over all of their input, against brute force on small tables."""

import collections
import hashlib

from layered_amq.queries import relational


def accepts(keys, bits_per_key=10, hashes=7, seed=1):
    """Membership in a flat portable filter over the keys."""
    m = max(64, bits_per_key * len(keys))

    def places(key):
        d = int(hashlib.md5(f"{key}:{seed}".encode()).hexdigest()[:15], 16)
        return {((d & (1 << 30) - 1) + j * (d >> 30 | 1)) % m for j in range(hashes)}

    held = set().union(*map(places, keys))
    return lambda key: places(key) <= held


def test_kmer_score_reads_whole_texts_of_all_documents(spark, tmp_path):
    late = "".join(chr(97 + i * 7 % 26) + str(i % 10) for i in range(300))
    rows = [
        (1, "fr", "Le chat dort\nbien. " * 30 + late), (2, "fr", "Été 😀 à la mer, " * 3), (3, "en", "the cat sleeps well " * 25 + late), (4, "en", "abcd"), (5, "en", "abcde"),
        (6, "de", "der Hund " * 40 + "😀😀 à la mer"), (8, "de", None), (10, "es", ""), (12, None, "Le chat dort"),
    ]
    spark.createDataFrame(rows, "doc_id long, lang string, text string").write.parquet(f"{tmp_path}/documents.parquet")
    grams = collections.defaultdict(collections.Counter)
    for _, lang, text in rows:
        t = (text or "").lower()
        grams[lang].update(t[i : i + 5] for i in range(len(t) - 4))
    accepted = accepts(set(grams["fr"]))
    want = {lang: (sum(c.values()), sum(n for g, n in c.items() if accepted(g))) for lang, c in grams.items() if c}
    assert {r.lang: (r.n, r.n_accepted) for r in relational.kmer_language_score(spark, str(tmp_path)).collect()} == want


def test_udtf_traces_every_key(spark):
    sf = "/root/testdata/sf0.01"
    keys = {r.o_custkey for r in spark.read.parquet(f"{sf}/orders.parquet").select("o_custkey").distinct().collect()}
    got = {tuple(r) for r in relational.udtf_layer_trace(spark, sf).collect()}
    assert {k for k, _, _ in got} == keys and max(keys) > 200
    assert got == {tuple(r) for r in relational.layer_trace(spark, sf).collect()}
