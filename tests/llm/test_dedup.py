import collections
import hashlib
import random
import re

from layered_amq.llm import blocks, jaccard, lines, suffixes
from layered_amq.llm.components import connected_components
from tests.llm.edge import ODD, empty_frame, odd_frame, odd_rows

LOW = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def made_texts(seed, n=160):
    """Invented texts with exact copies, near copies, shared passages, short and long ones."""
    rng = random.Random(seed)
    vocabulary = ["".join(rng.choice("abcdeé") for _ in range(rng.randrange(1, 8))) for _ in range(300)]
    passage = " ".join(rng.choice(vocabulary) for _ in range(40))
    out = []
    for i in range(n):
        kind = rng.randrange(6)
        if kind == 0 and out:
            out.append(rng.choice(out))
        elif kind == 1 and out:
            words = rng.choice(out).split(" ")
            for _ in range(rng.randrange(1, 4)):
                words[rng.randrange(len(words))] = rng.choice(vocabulary)
            out.append(" ".join(words))
        elif kind == 2:
            out.append(" ".join(rng.choice(vocabulary) for _ in range(rng.randrange(0, 7))))
        else:
            t = [rng.choice(vocabulary) + ("\n" if rng.random() < 0.08 else "") for _ in range(rng.randrange(20, 150))]
            if kind == 3:
                t.insert(rng.randrange(len(t)), passage)
            out.append(" ".join(t))
    return [(i * 3, t.upper() if rng.random() < 0.03 else t) for i, t in enumerate(out)]


def frame(spark, rows):
    return spark.createDataFrame(rows, "doc_id long, text string").repartition(5)


def test_block_names(spark):
    rows = made_texts(1) + [(10_000 + i, "q" * n) for i, n in enumerate((63, 64, 65, 128, 129, 128))]
    got = {r.doc_id: r for r in blocks.exact_groups(frame(spark, rows), block=64).collect()}
    groups = collections.defaultdict(list)
    for i, t in rows:
        groups[t.translate(LOW)].append(i)
    assert len(got) == len(rows)
    for t, ids in groups.items():
        for i in ids:
            r = got[i]
            assert (r.keep_id, r.group_size, r.kept, r.text_sha256) == (max(ids), len(ids), i == max(ids), hashlib.sha256(t.encode()).hexdigest())


def test_block_names_on_odd_rows(spark):
    got = blocks.exact_groups(odd_frame(spark), block=32).collect()
    sizes = collections.Counter((r[1] or "").translate(LOW) for r in odd_rows())
    assert len(got) == len(odd_rows())
    by = collections.Counter(r.group_size for r in got)
    assert by == collections.Counter(sizes[(r[1] or "").translate(LOW)] for r in odd_rows())
    assert blocks.exact_groups(empty_frame(spark)).count() == 0


def test_repeated_passages(spark):
    rows = made_texts(2) + [(9_000, "ab" * 400), (9_001, "x" * 99), (9_002, "x" * 100), (9_003, "x" * 101)]
    got = {r.doc_id: r for r in suffixes.repeated_passages(frame(spark, rows)).collect()}
    want = suffixes.brute_removed([(i, t.encode()) for i, t in rows])
    for i, t in rows:
        assert list(zip(got[i].spans[::2], got[i].spans[1::2], strict=True)) == want[i]
        raw, at, kept = t.encode(), 0, []
        for a, b in want[i]:
            kept.append(raw[at:a])
            at = b
        assert bytes(got[i].kept) == b"".join([*kept, raw[at:]])


def test_repeated_passages_on_odd_rows(spark):
    got = suffixes.passage_digests(odd_frame(spark)).collect()
    assert len(got) == len(odd_rows())
    want = suffixes.brute_removed([(suffixes.NULL_ID if r[0] is None else r[0], (r[1] or "").encode()) for r in {r[:2]: r for r in odd_rows()}.values()])
    for r in got:
        assert r.n_removed == sum(b - a for a, b in want[suffixes.NULL_ID if r.doc_id is None else r.doc_id])
    assert suffixes.passage_digests(empty_frame(spark)).count() == 0


def made_suffixes(rng, n, doc):
    import numpy as np

    out = np.zeros(n, suffixes.SUFFIX)
    out["text"] = [bytes(rng.choice(b"ab\x00") for _ in range(160)) + b"\x64\x3c" if rng.random() < 0.5 else b"a" * 160 + bytes([100, rng.randrange(3)]) for _ in range(n)]
    out["doc"], out["at"] = doc, [rng.randrange(1000) for _ in range(n)]
    return out


def test_index_family_merges_geometrically():
    rng = random.Random(21)
    family, every = suffixes.IndexFamily(), []
    for i in rng.sample(range(33), 33):
        every.append(suffixes.suffix_array(made_suffixes(rng, 100, i)))
        family.add(every[-1])
    sizes = [len(x) for x in family.levels]
    assert len(sizes) <= 8 and all(a >= 2 * b for a, b in zip(sizes, sizes[1:], strict=False))
    first = {}
    for a in every:
        for r in a.tolist():
            first[r[0]] = min(first.get(r[0], r[1:]), r[1:])
    assert {r[0]: r[1:] for r in family.merged().tolist()} == first and [r[0] for r in family.merged().tolist()] == sorted(first)
    for a in every:
        assert family.earlier(a).tolist() == [first[r[0]] < r[1:] for r in a.tolist()]


def test_passages_of_frequent_anchors_go_start_by_start(spark):
    rng = random.Random(22)
    word = lambda n: "".join(rng.choice("abcdefgh\x00é") for _ in range(n))
    common = word(45)
    tails = [word(70) for _ in range(5)]
    rows = [(i, word(rng.randrange(80)) + common + rng.choice(tails)[: rng.randrange(71)] + word(rng.randrange(40))) for i in range(120)]
    rows += [(500 + i, rows[i][1]) for i in range(10)]
    want = suffixes.brute_removed([(i, t.encode()) for i, t in rows])
    for frequent in (2, 50, suffixes.FREQUENT):
        got = {r.doc_id: r for r in suffixes.repeated_passages(frame(spark, rows), frequent=frequent).collect()}
        assert {i: list(zip(r.spans[::2], r.spans[1::2], strict=True)) for i, r in got.items()} == want


def distance(a, b):
    p = list(range(len(b) + 1))
    for i, x in enumerate(a):
        q = [i + 1]
        for j, y in enumerate(b):
            q.append(min(p[j] + (x != y), p[j + 1] + 1, q[j] + 1))
        p = q
    return p[-1]


def edited(rng, text, n, letters="abc "):
    b = list(text)
    for _ in range(n):
        kind, i = rng.randrange(3), rng.randrange(len(b) + 1)
        if kind == 0:
            b.insert(i, rng.choice(letters))
        elif i < len(b):
            if kind == 1:
                del b[i]
            else:
                b[i] = rng.choice(letters)
    return "".join(b)


def test_banded_distance():
    rng = random.Random(3)
    for _ in range(20_000):
        a = "".join(rng.choice("ab c") for _ in range(rng.randrange(0, 16)))
        b, k = edited(rng, a, rng.randrange(5)), rng.choice([1, 2, 3])
        assert lines.within(a, b, k) == (distance(a, b) <= k)


def brute_lines(rows, edits=lines.EDITS):
    """Kept text of each document by definition."""
    first = {}
    for i, t in sorted(rows):
        for no, line in enumerate(t.split("\n")):
            if len(line) >= lines.LEAST:
                first.setdefault(line, (i, no))
    long = [x for x in first if len(x) >= lines.LEAST_NEAR]
    near = {max(first[a], first[b]) for k, a in enumerate(long) for b in long[:k] if abs(len(a) - len(b)) <= edits and sum((collections.Counter(a) - collections.Counter(b)).values()) <= edits and distance(a, b) <= edits}
    return {i: "\n".join(x for no, x in enumerate(t.split("\n")) if len(x) < lines.LEAST or first[x] == (i, no) and (i, no) not in near) for i, t in rows}


def test_line_dedup(spark):
    rng = random.Random(8)
    base = ["".join(rng.choice("abcdefgh éü") for _ in range(rng.randrange(5, 80))) for _ in range(60)]
    rows = [(i, "\n".join(edited(rng, rng.choice(base), rng.choice([0, 0, 0, 1, 2, 3])) for _ in range(rng.randrange(1, 6)))) for i in range(120)]
    got = {r.doc_id: r.text for r in lines.dedup_lines(frame(spark, rows)).collect()}
    assert got == brute_lines(rows)


def test_long_lists_are_split(spark):
    rng = random.Random(12)
    head, tail = "a long beginning that all of these share, ", " and a shared end"
    texts = [head + "".join(rng.choice("abcdefgh") for _ in range(rng.randrange(4, 9))) + (tail if rng.random() < 0.7 else "") for _ in range(300)] + ["abc" * rng.randrange(1, 5) for _ in range(20)]
    texts += ["".join(rng.choice("abc") for _ in range(rng.randrange(3, 7))) for _ in range(60)]
    rows = [(i, "\n".join(rng.choice(texts) for _ in range(3))) for i in range(150)]
    want = {i: t for i, t in brute_lines(rows).items()}
    for limit, hot in ((4, lines.HOT), (40, lines.HOT), (lines.LIST, lines.HOT), (40, 2), (lines.LIST, 30)):
        marks = {r.doc: {*r.exact, *r.near} for r in lines.line_marks(frame(spark, rows).select("doc_id", "text"), limit=limit, hot=hot).collect()}
        assert {i: "\n".join(x for no, x in enumerate(t.split("\n")) if no not in marks.get(i, ())) for i, t in rows} == want


def test_one_row_for_each_line_of_a_group_of_near_copies(spark):
    rng = random.Random(13)
    base = "".join(rng.choice("abcdefgh ") for _ in range(60))
    texts = [base] + [base[:k] + "#" + base[k + 1 :] for k in range(60)] + [base[:k] + "+" + base[k:] for k in range(60)]
    rows = [(i, t) for i, t in enumerate(texts)]
    docs = frame(spark, rows)
    first = docs.select("doc_id").count()
    marks = lines.line_marks(docs)
    assert first == 121 and {r.doc: list(r.near) for r in marks.collect()} == {i: [0] for i in range(1, 121)}
    assert lines.first_near([t for _, t in rows], 2) == list(range(1, 121))


def test_line_dedup_on_odd_rows(spark):
    got = lines.dedup_lines(odd_frame(spark))
    assert got.columns[: len(odd_frame(spark).columns)] == odd_frame(spark).columns
    rows = got.collect()
    assert len(rows) == len(odd_rows())
    want = brute_lines([(i, t or "") for i, t in {(suffixes.NULL_ID if r[0] is None else r[0], r[1]) for r in odd_rows()}])
    for r in rows:
        assert r.text == want[suffixes.NULL_ID if r.doc_id is None else r.doc_id]
    assert lines.line_report(empty_frame(spark)).count() == 0


def brute_components(rows, words=5):
    sets = {}
    for i, t in rows:
        w = re.findall(r"[^\x20\x09-\x0D]+", t.translate(LOW))
        sets[i] = frozenset(tuple(w[k : k + words]) for k in range(max(1, len(w) - words + 1))) if w else frozenset()
    parent = {i: i for i in sets}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    ids = sorted(sets)
    for k, a in enumerate(ids):
        for b in ids[:k]:
            both = len(sets[a] & sets[b])
            if both and 100 * both >= 80 * (len(sets[a]) + len(sets[b]) - both):
                x, y = find(a), find(b)
                parent[max(x, y)] = min(x, y)
    return {i: (len(sets[i]), find(i)) for i in sets}


def test_jaccard_components(spark):
    for seed in (4, 5):
        rows = made_texts(seed)
        rng = random.Random(seed)
        chain = [f"w{k}" for k in range(60)]
        for k in range(40):  # a chain of small changes: its ends are far apart
            chain[rng.randrange(60)] = f"c{k}"
            rows.append((50_000 + k, " ".join(chain)))
        got = {r.doc_id: (r.n_shingles, r.component_id) for r in jaccard.jaccard_components(frame(spark, rows)).collect()}
        assert got == brute_components(rows)


def test_jaccard_on_odd_rows(spark):
    got = jaccard.jaccard_components(odd_frame(spark)).collect()
    assert len(got) == len(odd_rows())
    want = brute_components([(suffixes.NULL_ID if r[0] is None else r[0], r[1] or "") for r in odd_rows()])
    for r in got:
        n, c = want[suffixes.NULL_ID if r.doc_id is None else r.doc_id]
        assert (r.n_shingles, r.component_id) == (n, None if c == suffixes.NULL_ID else c)
    assert jaccard.jaccard_components(empty_frame(spark)).count() == 0


def test_keep_one_keeps_columns(spark):
    df = spark.createDataFrame([r for r in odd_rows() if r[0] is not None], ODD).dropDuplicates(["doc_id"]).withColumnRenamed("z", "_kept")
    out = jaccard.keep_one(df)
    assert out.columns == df.columns
    want = brute_components([(r.doc_id, r.text or "") for r in df.collect()])
    assert {r.doc_id for r in out.collect()} == {i for i, (_, c) in want.items() if c == i}


def test_components(spark):
    rng = random.Random(9)
    links = [(rng.randrange(300), rng.randrange(300)) for _ in range(180)] + [(1000 + i, 1001 + i) for i in range(70)] + [(3000 + i, 2999 + i) for i in range(70)]
    got = {r.node: r.label for r in connected_components(spark.createDataFrame(links, "a long, b long")).collect()}
    parent = {x: x for p in links for x in p}
    for _ in range(80):
        for a, b in links:
            parent[a] = parent[b] = min(parent[a], parent[b])
    assert got == {x: v for x, v in parent.items() if any(a != b and x in (a, b) for a, b in links)}
    assert connected_components(spark.createDataFrame([], "a long, b long")).count() == 0
    assert connected_components(spark.createDataFrame([(None, 1), (2, None), (5, 5)], "a long, b long")).count() == 0


def test_components_of_a_rising_chain_take_few_rounds(spark, monkeypatch):
    written = []
    from layered_amq.llm import components

    real = components.materialise
    monkeypatch.setattr(components, "materialise", lambda df, name: written.append(name) or real(df, name))
    links = spark.range(500).selectExpr("id a", "id + 1 b")
    assert {r.label for r in connected_components(links).collect()} == {0}
    assert written.count("edges") <= 22
