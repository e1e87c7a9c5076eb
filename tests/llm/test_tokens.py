import hashlib
import random
import zlib

import numpy as np
import pytest

from layered_amq.llm import bpe, packing, wordpiece
from tests.llm.edge import empty_frame, odd_frame, odd_rows

tokens = pytest.importorskip("layered_amq._tokenizer_assets")
PIECES = ["a", "é", " ", "\n", "1", "_", "😀", "\x85", "\x1c", "　", "the ", "’s", "'s", "中", "ß", "\t", "x" * 50, "²", "\xa0", "½", "ª"]


def random_texts(n, seed=1):
    rng = random.Random(seed)
    return ["".join(rng.choice(PIECES) for _ in range(rng.randrange(30))) for _ in range(n)]


def test_bpe_is_tiktokens(spark):
    import tiktoken

    path = tokens.path("byte_bpe_multi_50k.tiktoken")
    enc = bpe.encoder(path, tokens.PATTERN)
    ref = tiktoken.Encoding("ref", pat_str=tokens.PATTERN, mergeable_ranks=enc.ranks, special_tokens={})
    for t in random_texts(3000):
        ids = enc.encode(t)
        assert np.frombuffer(ids, "<u4").tolist() == ref.encode_ordinary(t)
        assert enc.decode(ids) == t.encode()
    texts = {x[0]: x[1] or "" for x in odd_rows()}
    got = bpe.bpe_digests(odd_frame(spark), path, tokens.PATTERN).collect()
    assert len(got) == len(odd_rows())
    for r in got:
        ids = ref.encode_ordinary(texts[r.doc_id])
        assert (r.n_tokens, r.ids_sha256) == (len(ids), hashlib.sha256(np.array(ids, "<u4").tobytes()).hexdigest())
        assert r.decoded_sha256 == hashlib.sha256(texts[r.doc_id].encode()).hexdigest()
    assert bpe.bpe_digests(empty_frame(spark), path, tokens.PATTERN).count() == 0


def test_bpe_columns_round_trip(spark):
    path = tokens.path("byte_bpe_multi_50k.tiktoken")
    df = odd_frame(spark).where("doc_id is not null").dropDuplicates(["doc_id"])
    back = bpe.bpe_decode(bpe.bpe_encode(df, path, tokens.PATTERN), path, tokens.PATTERN)
    texts = {x[0]: x[1] or "" for x in odd_rows()}
    assert all(bytes(r.data) == texts[r.doc_id].encode() for r in back.collect())


def greedy(word, initial, inner):
    n = i = 0
    while i < len(word):
        for j in range(len(word), i, -1):
            if word[i:j] in (inner if i else initial):
                break
        else:
            return 0
        n, i = n + 1, j
    return n


def test_automaton_is_greedy_longest_match():
    rng = random.Random(4)
    for _ in range(300):
        initial = {"".join(rng.choice("abc") for _ in range(rng.randrange(1, 5))) for _ in range(rng.randrange(1, 8))}
        inner = {"".join(rng.choice("abc") for _ in range(rng.randrange(1, 5))) for _ in range(rng.randrange(0, 8))}
        m = wordpiece.LongestMatch(initial, inner)
        for _ in range(60):
            w = "".join(rng.choice("abcd") for _ in range(rng.randrange(1, 12)))
            assert m.count(w) == greedy(w, initial, inner), (w, initial, inner)


def test_wordpiece_counts(spark):
    path = tokens.path("piece_bpe_32k.model")
    initial, inner = map(set, wordpiece.vocabulary(path))
    texts = {x[0]: x[1] or "" for x in odd_rows()}
    got = wordpiece.wordpiece_counts(odd_frame(spark), path).collect()
    assert len(got) == len(odd_rows())
    for r in got:
        counts = [greedy(w, initial, inner) for w in wordpiece.WORDS.findall(texts[r.doc_id])]
        assert (r.n_words, r.n_tokens, r.n_unknown) == (len(counts), sum(counts) + counts.count(0), counts.count(0))
    assert wordpiece.wordpiece_counts(empty_frame(spark), path).count() == 0


def test_fast_ids_are_the_tokenizers():
    enc = packing.tokenizer(tokens.path("byte_bpe_50k.json"))
    for t in [*random_texts(3000, 5), "a<|endoftext|>b"]:
        assert enc(t).tolist() == enc.full.encode(t, add_special_tokens=False).ids


def check_pieces(rows, capacity, ids_of):
    docs, bins = {}, {}
    for r in rows:
        docs.setdefault(r[0], []).append(r)
        bins.setdefault(r[4], []).append(r)
    for key, pieces in docs.items():
        at = 0
        for r in sorted(pieces, key=lambda x: x[1]):
            assert r[1] == at
            assert r[2] == ids_of[key][at : at + len(r[2])]
            at += len(r[2])
        assert at == len(ids_of[key])
    padding = 0
    for pieces in bins.values():
        at = 0
        for r in sorted(pieces, key=lambda x: x[5]):
            assert r[5] == at
            at += len(r[2])
        assert at <= capacity
        padding += 0 if at & at - 1 == 0 else capacity - at
    return padding, bins


@pytest.mark.parametrize("segments", [4, 64])
def test_packer_loses_nothing(segments):
    rng = random.Random(6)
    ids_of = {k: [rng.randrange(1000) for _ in range(int(rng.expovariate(1 / 300)) + 1)] for k in range(3000)}
    p = packing.VectorPacker(2048, segments, 2048)
    rows = []
    for k, ids in ids_of.items():
        rows.extend(p.add(k, np.array(ids, "<u4")))
    rows.extend(p.finish())
    rows = [(k, s, part.tolist(), tot, seq, off) for k, s, part, tot, seq, off in rows]
    padding, bins = check_pieces(rows, 2048, ids_of)
    total = sum(map(len, ids_of.values()))
    assert max(map(len, bins.values())) <= segments + 1
    if segments == 64:
        assert padding < 0.01 * total


def test_packer_keeps_instruction_examples_whole_and_loss_bounded():
    rng = random.Random(7)
    p = packing.VectorPacker(512, 8, 200, cut=False)
    loss, rows = {}, []
    for k in range(500):
        n = rng.randrange(20, 400)
        loss[k] = rng.randrange(0, min(n, 200))
        rows.extend(p.add(k, np.arange(n), loss[k]))
    rows.extend(p.finish())
    assert len(rows) == 500
    bins = {}
    for k, _, part, _, seq, _ in rows:
        b = bins.setdefault(seq, [0, 0, 0])
        b[0], b[1], b[2] = b[0] + len(part), b[1] + 1, b[2] + loss[k]
    assert all(a <= 512 and s <= 8 and x <= 200 for a, s, x in bins.values())
    with pytest.raises(ValueError):
        list(p.add(1, np.arange(300), 250))


def test_packed_documents(spark):
    path = tokens.path("byte_bpe_50k.json")
    enc = packing.tokenizer(path)
    rows = [r for r in odd_rows() if r[0] not in (7, 8, None)]
    from tests.llm.edge import ODD

    df = spark.createDataFrame(rows, ODD).repartition(2)
    got = packing.pack_documents(df, path, with_ids=True).collect()
    ids_of = {r[0]: [*enc(r[1] or "").tolist(), 1] for r in rows}
    check_pieces([(r.doc_id, r.start, list(r.ids), r.doc_tokens, r.sequence_id, r.offset) for r in got], 2048, ids_of)
    assert all(r.ids_crc32 == zlib.crc32(np.array(r.ids, "<u4").tobytes()) and r.doc_tokens == len(ids_of[r.doc_id]) and r.length == len(r.ids) for r in got)
    assert sum(r.length for r in packing.pack_documents(odd_frame(spark), path).collect()) == sum(len(enc(r[1] or "")) + 1 for r in odd_rows())
    assert packing.pack_documents(empty_frame(spark), path).count() == 0
