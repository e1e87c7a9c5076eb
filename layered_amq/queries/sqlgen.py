"""SQL oracles of filters, by set algebra: a layer is its set of positions, a member has all of its own there."""

from __future__ import annotations

import re
from collections.abc import Sequence


def digest_sql(key: str, seed: int) -> str:
    return f"CAST('0x' || substr(md5(CAST({key} AS VARCHAR) || ':{seed}'), 1, 15) AS BIGINT)"


def positions_sql(source: str, seed: int, hashes: int, size: str, keep: str = "key") -> str:
    """(key, p): every key's positions in a layer of `size` bits."""
    d = digest_sql("key", seed)
    return f"SELECT {keep}, ((d & 1073741823) + i * ((d >> 30) | 1)) % m AS p FROM (SELECT {keep}, {d} AS d FROM {source}), range({hashes}) t(i), {size}"


def through_sql(source: str, layer: int, seed: int, hashes: int, prefix: str = "") -> str:
    """Keys of a source (distinct) that a layer accepts."""
    return f"SELECT key FROM ({positions_sql(source, seed, hashes, f'{prefix}m{layer}')}) WHERE p IN (SELECT p FROM {prefix}b{layer}) GROUP BY key HAVING count(*) = {hashes}"


def stack_ctes(positives: str, frequent: str, asked: str, bits: Sequence[int], hashes: Sequence[int], least: int = 64, prefix: str = "", first_seed: int = 1) -> list[str]:
    """CTEs of a stack built and probed: s<l> is what layer l holds, q<l> the asked keys that pass layers 1 to l.

    positives, frequent and asked are names of relations of one distinct column `key`.
    """
    out, held = [], [positives, frequent]
    q = asked
    for i, (b, k) in enumerate(zip(bits, hashes, strict=True)):
        layer, side, seed = i + 1, i % 2, first_seed + i
        out.append(f"{prefix}s{layer} AS (SELECT key FROM {held[side]})")
        out.append(f"{prefix}m{layer} AS (SELECT greatest({least}, {b} * count(*)) AS m FROM {prefix}s{layer})")
        out.append(f"{prefix}b{layer} AS (SELECT DISTINCT p FROM ({positions_sql(f'{prefix}s{layer}', seed, k, f'{prefix}m{layer}')}))")
        if layer < len(bits):
            out.append(f"{prefix}x{layer} AS ({through_sql(held[1 - side], layer, seed, k, prefix)})")
            held[1 - side] = f"{prefix}x{layer}"
        out.append(f"{prefix}q{layer} AS ({through_sql(q, layer, seed, k, prefix)})")
        q = f"{prefix}q{layer}"
    return out


def verdict_sql(layers: int, prefix: str = "", key: str = "a.key", stops: bool = True) -> tuple[str, str, str]:
    """accepted, layers_probed and decided_by of an asked key, from which q<l> have it.

    A stack ends before the first negative layer that would be empty, unless it is of fixed length.
    """

    def whole(n: int) -> tuple[str, str, str]:
        conditions = [f"{key} NOT IN (SELECT key FROM {prefix}q{i})" for i in range(1, n + 1)]
        accepted = " ".join(f"WHEN {c} THEN {'true' if i % 2 == 0 else 'false'}" for i, c in enumerate(conditions, 1))
        probed = " ".join(f"WHEN {c} THEN {i}" for i, c in enumerate(conditions, 1))
        return f"CASE {accepted} ELSE true END", f"CASE {probed} ELSE {n} END", f"CASE {probed} ELSE 0 END"

    cut = [(f"NOT EXISTS (SELECT 1 FROM {prefix}s{even})", whole(even - 1)) for even in range(2, layers, 2) if stops]
    full = whole(layers)
    if not cut:
        return full
    return tuple("CASE " + " ".join(f"WHEN {c} THEN {w[i]}" for c, w in cut) + f" ELSE {full[i]} END" for i in range(3))


def size_sql(prefix: str = "") -> str:
    """Bits of a stack of three layers; without surviving negatives it has only the first."""
    return f"(SELECT m FROM {prefix}m1) + CASE WHEN NOT EXISTS (SELECT 1 FROM {prefix}s2) THEN 0 ELSE (SELECT m FROM {prefix}m2) + (SELECT m FROM {prefix}m3) END"


JOIN_CTES = [
    "P AS (SELECT c_custkey AS key FROM customer WHERE c_mktsegment = 'BUILDING')",
    "lg AS (SELECT o_custkey AS key FROM orders)",
    "neg AS (SELECT key FROM lg WHERE key NOT IN (SELECT key FROM P))",
    "hist AS (SELECT key, count(*) AS cnt FROM neg GROUP BY key)",
    "F AS (SELECT key FROM hist ORDER BY cnt DESC, key LIMIT (SELECT count(*) FROM P))",
    "A AS (SELECT DISTINCT key FROM lg)",
]
TEXT_CTES = [
    "P AS (SELECT DISTINCT key FROM (SELECT unnest(regexp_extract_all(lower(text), '[a-z]+')) AS key FROM benchmark))",
    "lg AS (SELECT unnest(regexp_extract_all(lower(text), '[a-z]+')) AS key FROM documents)",
    *JOIN_CTES[2:],
]
URL_KEY = "lower(regexp_extract(bare, '^[^/]*')) || regexp_replace(bare, '^[^/]*', '')"
URL_CTES = [
    f"pg AS (SELECT {URL_KEY} AS key FROM (SELECT regexp_replace(regexp_replace(url, '^[A-Za-z][A-Za-z0-9+.-]*://', ''), '[?#].*$', '') AS bare FROM pages WHERE url IS NOT NULL))",
    "ph AS (SELECT key, regexp_extract(key, '^[^/]*') AS host FROM pg)",
    "P AS (SELECT DISTINCT key FROM ph WHERE regexp_matches(host, 'casino-win|cheap-pills|free-bets|adult-x'))",
    "lg AS (SELECT key FROM (SELECT key, unnest(range(n)) AS i FROM ph JOIN (SELECT host, count(*) AS n FROM ph GROUP BY host) USING (host)))",
    *JOIN_CTES[2:],
]
PACKET_CTES = [
    "ev AS (SELECT user_id * 100 + CAST(json_extract_string(props, '$.k') AS BIGINT) AS key, event_type FROM events)",
    "P AS (SELECT DISTINCT key FROM ev WHERE event_type = 'error')",
    "lg AS (SELECT key FROM ev)",
    *JOIN_CTES[2:],
]
SUSPECT_CTES = [
    "P AS (SELECT user_id AS key FROM events GROUP BY user_id HAVING avg(CASE WHEN event_type = 'error' THEN 1.0 ELSE 0.0 END) > 0.27)",
    "lg AS (SELECT user_id AS key FROM events)",
    *JOIN_CTES[2:],
]
DIGEST_CTES = [
    "d AS (SELECT doc_id, md5(text) AS key FROM documents)",
    "P AS (SELECT DISTINCT key FROM d WHERE doc_id % 2 = 0)",
    "lg AS (SELECT key FROM d WHERE doc_id % 2 = 1)",
    *JOIN_CTES[2:],
]
VECTOR_CTES = [
    "v AS (SELECT list_aggregate(list_transform(embedding, lambda x: CASE WHEN x >= 0 THEN '1' ELSE '0' END), 'string_agg', '') AS key, label FROM embeddings)",
    "P AS (SELECT DISTINCT key FROM v WHERE label = 0)",
    "lg AS (SELECT key FROM v WHERE label <> 0)",
    *JOIN_CTES[2:],
]
LABEL_CTES = [
    "P AS (SELECT DISTINCT doc_id AS key FROM labels WHERE toxic = 1)",
    "lg AS (SELECT doc_id AS key FROM labels)",
    *JOIN_CTES[2:],
]
CONVERSATION_CTES = [
    "c AS (SELECT conv_id, md5(text) AS key FROM conversations)",
    "P AS (SELECT DISTINCT key FROM c WHERE conv_id % 2 = 0)",
    "lg AS (SELECT key FROM c WHERE conv_id % 2 = 1)",
    *JOIN_CTES[2:],
]


RANKED = f"""ranked AS (SELECT row_number() OVER (ORDER BY d, key) AS rank, key FROM (SELECT key, {digest_sql('key', 0)} AS d FROM (SELECT DISTINCT 1000000000 + l_orderkey * 8 + l_linenumber AS key FROM lineitem)))"""
INT_CTES = [
    RANKED,
    "wt AS (SELECT rank, key, rank ** (-0.75) / sum(rank ** (-0.75)) OVER () AS weight FROM ranked)",
    "edges AS (SELECT key, round(hi - weight, 12) AS lo, CASE WHEN rank = (SELECT max(rank) FROM wt) THEN 1.0 ELSE round(hi, 12) END AS hi FROM (SELECT rank, key, weight, sum(weight) OVER (ORDER BY rank) AS hi FROM wt))",
    "drawn AS (SELECT key FROM (SELECT (i + 0.5::DOUBLE) / n AS q FROM (SELECT n, unnest(range(n)) AS i FROM (SELECT 2 * count(*) AS n FROM ranked))) JOIN edges ON q > lo AND q <= hi)",
    "P AS (SELECT c_custkey AS key FROM customer)",
    "lg AS (SELECT key FROM drawn UNION ALL SELECT key FROM P)",
    *JOIN_CTES[2:],
]


def with_sql(ctes: Sequence[str], select: str) -> str:
    """Each relation is computed once: inlined, the layers of a deep stack would be computed again and again."""
    return "WITH " + ",\n".join(re.sub(r"^(\w+) AS \(", r"\1 AS MATERIALIZED (", c, count=1) for c in ctes) + "\n" + select
