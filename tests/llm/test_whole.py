"""Documents and lines of any size take part in the corpus operators."""

import random
import uuid

import numpy as np

from layered_amq.llm import jaccard, lines, secrets, suffixes


def test_jaccard_of_documents_with_very_many_shingles(spark):
    words = [f"w{i}" for i in range(320_000)]
    near = words[:160_000] + ["x"] + words[160_001:]
    other = [f"v{i}" for i in range(300_500)]
    rows = [(1, "a few words that nobody else has"), (2, " ".join(words)), (3, " ".join(near)), (4, " ".join(other)), (5, "a few words that nobody else has")]
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in jaccard.jaccard_components(spark.createDataFrame(rows, "doc_id long, text string").repartition(3)).collect()}
    assert got == {1: (3, 1), 2: (319_996, 2), 3: (319_996, 2), 4: (300_496, 4), 5: (3, 1)}


def random_text(seed, n_bytes):
    return random.Random(seed).randbytes(n_bytes // 2).hex()


def test_anchors_of_long_texts_are_within_their_strings():
    raw = random_text(1, 40_000).encode()
    whole, parts = suffixes.Text([raw]), suffixes.Text([raw], bits=8)
    for name in ("first", "last", "place"):
        assert np.array_equal(getattr(whole, name), getattr(parts, name))
    low = np.array([whole.grams[i : i + suffixes.WINDOW].argmin() + i for i in range(len(raw) - suffixes.LENGTH + 1)])
    assert np.array_equal(np.repeat(whole.place, whole.last - whole.first + 1), low)


def test_passages_beyond_16_mb_of_a_document(spark):
    passage = random_text(2, 3_000)
    long = random_text(3, 17 << 20) + "|"
    rows = [(1, passage), (2, long + passage), (3, "~" + passage[50:1_000])]
    got = {r.doc_id: list(r.spans) for r in suffixes.repeated_passages(spark.createDataFrame(rows, "doc_id long, text string")).select("doc_id", "spans").collect()}
    assert got == {1: [], 2: [len(long), len(long) + 3_000], 3: [1, 951]}


def test_short_lines_are_judged(spark):
    rows = [(1, "Les.\nA.\n\nZ"), (2, "Les.\nA.\n\nquite different"), (3, "Lex!\nsome other line 1"), (4, "some other lime 2"), (5, "Z\nY")]
    got = {r.doc_id: (r.text, r.n_exact, r.n_near) for r in lines.dedup_lines(spark.createDataFrame(rows, "doc_id long, text string").repartition(3)).collect()}
    assert got == {1: ("Les.\nA.\n\nZ", 0, 0), 2: ("\nquite different", 2, 0), 3: ("some other line 1", 0, 1), 4: ("", 0, 1), 5: ("Y", 1, 0)}


def test_secrets_of_each_alphabet_are_found(spark):
    rng = random.Random(11)
    some = lambda letters, n: "".join(rng.choice(letters) for _ in range(n))
    kinds = {
        "upper hex": lambda: some("0123456789ABCDEF", 40), "long upper hex": lambda: some("0123456789ABCDEF", 64), "uuid": lambda: str(uuid.UUID(int=rng.getrandbits(128), version=4)),
        "upper uuid": lambda: str(uuid.UUID(int=rng.getrandbits(128), version=4)).upper(), "hex": lambda: some("0123456789abcdef", 28), "letters": lambda: some("abcdefghijklmnopqrstuvwxyz", 24),
    }
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet").select("doc_id", "text").where("text is not null")
    table = secrets.train(secrets.default_sample(docs, sample_random=1_000))
    rows = [(i, f"see {make()} now") for i, make in enumerate(make for make in kinds.values() for _ in range(100))]
    found = secrets.secret_spans(spark.createDataFrame(rows, "doc_id long, text string"), table).where("size(random) > 0").select("doc_id").collect()
    recall = {kind: sum(r.doc_id // 100 == i for r in found) / 100 for i, kind in enumerate(kinds)}
    assert min(recall.values()) >= 0.95, recall
    plain = spark.createDataFrame([(1, "read_documents_from_the_store internationalisation/of/identifiers countDistinctKeysByLanguage")], "doc_id long, text string")
    assert secrets.secret_spans(plain, table).first().random == []
