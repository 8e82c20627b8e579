"""DuckDB SQL of the registered queries: sketches rebuilt from the tables, answers by exhaustive scan."""

from __future__ import annotations

import hashlib

from nearkeys.functions.bits import parts, signed
from nearkeys.functions.signatures import planes

_H = "('0x' || substr(md5({0}), 1, 16))::UBIGINT"


def _recombine(bits: list[str]) -> str:
    """A signed word from 64 boolean expressions, the last with negative weight."""
    terms = [f"CASE WHEN {b} THEN {(-1 if i == 63 else 1) * 2**i}::HUGEINT ELSE 0::HUGEINT END" for i, b in enumerate(bits)]
    return f"({' + '.join(terms)})::BIGINT"


def _signed(unsigned: str) -> str:
    return f"(CASE WHEN {unsigned} >= 9223372036854775808 THEN {unsigned}::HUGEINT - 18446744073709551616 ELSE {unsigned}::HUGEINT END)::BIGINT"


def words(table: str, object_id: str, text: str) -> str:
    return f"SELECT {object_id} AS object_id, unnest(list_filter(string_split_regex(lower({text}), '[ \\n\\t\\r]+'), lambda w: w <> '')) AS f FROM {table}"


def shingle_rows(table: str, object_id: str, text: str, w: int) -> str:
    gram = " || ' ' || ".join(f"ws[i + {j}]" for j in range(w))
    return f"""SELECT object_id, unnest(list_transform(range(1, len(ws) - {w - 2}), lambda i: {gram})) AS f FROM (
      SELECT {object_id} AS object_id, list_filter(string_split_regex(lower({text}), '[ \\n\\t\\r]+'), lambda w: w <> '') AS ws FROM {table}) WHERE len(ws) >= {w}"""


def simhash(features: str, every: str) -> str:
    """SimHash rows over ``features`` (object_id, f); ``every`` lists all object ids."""
    sums = ", ".join(f"sum(CASE WHEN (h >> {i}) & 1 = 1 THEN 1 ELSE -1 END) AS s{i}" for i in range(64))
    key = _recombine([f"s{i} > 0" for i in range(64)])
    return f"""SELECT e.object_id, coalesce({key}, 0) AS key, s0 IS NULL AS empty FROM ({every}) e LEFT JOIN (
      SELECT object_id, {sums} FROM (SELECT object_id, {_H.format("f")} AS h FROM ({features})) GROUP BY object_id) s ON s.object_id = e.object_id"""


def ids(table: str, object_id: str) -> str:
    return f"SELECT {object_id} AS object_id FROM {table}"


PAGE_TEXT = "regexp_replace(regexp_replace(regexp_replace(html, '(?s)<(script|style)[^>]*>.*?</(script|style)>', ' ', 'g'), '<[^>]*>', ' ', 'g'), '[ \\n\\t\\r]+', ' ', 'g')"
TURNS = "(SELECT conv_id * 1000 + turn AS id, text FROM conversations)"

SIMHASH = {
    "documents": simhash(words("documents", "doc_id", "text"), ids("documents", "doc_id")),
    "pages": simhash(words("pages", "page_id", PAGE_TEXT), ids("pages", "page_id")),
    "conversations": simhash(words(TURNS, "id", "text"), ids(TURNS, "id")),
    "benchmark": simhash(words("benchmark", "item_id", "text"), ids("benchmark", "item_id")),
}


_STEM = "regexp_replace(w, '(ing|edly|ed|ly|es|s)$', '')"
STEMMED = simhash(
    f"SELECT object_id, CASE WHEN length(w) > 6 THEN {_STEM} ELSE w END AS f FROM (SELECT object_id, f AS w FROM ({words('documents', 'doc_id', 'text')}))", ids("documents", "doc_id")
)


def odd_sketch() -> str:
    distinct = f"SELECT DISTINCT object_id, f FROM ({shingle_rows('documents', 'doc_id', 'text', 3)})"
    spot = f"bit_xor(1::UBIGINT << ({_H.format('f')} % 64))"
    return f"""SELECT e.object_id, coalesce({_signed('x')}, 0) AS key, x IS NULL AS empty FROM ({ids('documents', 'doc_id')}) e
      LEFT JOIN (SELECT object_id, {spot} AS x FROM ({distinct}) GROUP BY object_id) s ON s.object_id = e.object_id"""


def bbit() -> str:
    rows = f"SELECT object_id, {_H.format('f')} & 2147483647 AS h FROM ({words('documents', 'doc_id', 'text')})"
    mins, bits = [], []
    for j in range(64):
        salt = int(hashlib.md5(f"minhash:{j}".encode()).hexdigest()[:8], 16)
        mins.append(f"min(((xor(h, {salt & (2**31 - 1)}::UBIGINT))::HUGEINT * {(salt >> 1) | 1}) % 2147483648) AS m{j}")
        bits.append(f"m{j} % 2 = 1")
    return f"""SELECT e.object_id, coalesce({_recombine(bits)}, 0) AS key, m0 IS NULL AS empty FROM ({ids('documents', 'doc_id')}) e
      LEFT JOIN (SELECT object_id, {', '.join(mins)} FROM ({rows}) GROUP BY object_id) s ON s.object_id = e.object_id"""


def hyperplane() -> str:
    w = planes(64, 64)
    sums = [f"list_dot_product(v, {[int(x) for x in row]}::DOUBLE[]) > 0" for row in w]
    return f"SELECT vec_id AS object_id, {_recombine(sums)} AS key, false AS empty FROM (SELECT vec_id, list_transform(embedding, lambda x: floor(x::DOUBLE * 1048576)) AS v FROM embeddings)"


UNIFORM = f"SELECT row_number() OVER () AS object_id, {_signed(_H.format(chr(40) + 'l_orderkey || chr(58) || l_partkey || chr(58) || l_suppkey || chr(58) || l_linenumber' + chr(41)))} AS key, false AS empty FROM lineitem"


def record(table: str, object_id: str, columns: dict[str, str]) -> str:
    feats = ", ".join(f"'{n}=' || ({x})::VARCHAR" for n, x in columns.items())
    rows = f"SELECT {object_id} AS object_id, unnest(list_filter([{feats}], lambda x: x IS NOT NULL)) AS f FROM {table}"
    return simhash(rows, ids(table, object_id))


RECORDS = {
    "part": ("part", "p_partkey", {"brand": "p_brand", "type": "p_type", "size": "p_size", "price": "floor(p_retailprice / 100)::BIGINT"}),
    "customer": ("customer", "c_custkey", {"nation": "c_nationkey", "segment": "c_mktsegment", "balance": "floor(c_acctbal / 1000)::BIGINT"}),
    "supplier": ("supplier", "s_suppkey", {"nation": "s_nationkey", "balance": "floor(s_acctbal / 1000)::BIGINT"}),
    "orders": ("orders", "o_orderkey", {"status": "o_orderstatus", "priority": "o_orderpriority", "price": "floor(o_totalprice / 20000)::BIGINT", "month": "month(o_orderdate)::BIGINT"}),
}
SOURCES = {"documents": SIMHASH["documents"], "pages": SIMHASH["pages"], "odd": odd_sketch(), "bbit": bbit(), "embeddings": hyperplane(), "uniform": UNIFORM} | {n: record(*x) for n, x in RECORDS.items()}


def dictionary(source: str, m: int = 64) -> str:
    key = "key" if m == 64 else f"key & {2**m - 1}"
    return f"SELECT DISTINCT {key} AS key_id, {key} AS key FROM ({SOURCES[source]}) WHERE NOT empty"


_D = "('0x' || substr(md5(key::VARCHAR), 1, 8))::UBIGINT"
_KIND = f"CASE WHEN ({_D} // {{0}}) % 2 = 0 THEN 'heldout' ELSE 'member' END"


def with_queries(source: str, *, m: int = 64, one_in: int = 10, perturbed: int | None = None) -> str:
    """CTEs ``keys`` (after removing held-out keys) and ``queries``."""
    ctes = f"WITH dict AS MATERIALIZED ({dictionary(source, m)}), sample AS (SELECT key_id AS query_id, key AS qkey, {_KIND.format(one_in)} AS kind FROM dict WHERE {_D} % {one_in} = 0), keys AS (SELECT key_id, key FROM dict WHERE NOT ({_D} % {one_in} = 0 AND ({_D} // {one_in}) % 2 = 0))"
    if perturbed is None:
        return ctes + ", queries AS (SELECT * FROM sample)"
    mask = " + ".join(f"CASE WHEN flips > {j} THEN (1::UBIGINT << ((start + {7 * j}) % {m}))::HUGEINT ELSE 0::HUGEINT END" for j in range(perturbed))
    return ctes + f""", flipped AS (SELECT query_id, qkey, flips, ('0x' || substr(md5(query_id::VARCHAR || ':' || flips::VARCHAR), 1, 6))::UBIGINT % {m} AS start
      FROM sample, range(0, {perturbed + 1}) t(flips) WHERE kind = 'member'),
      queries AS (SELECT query_id::VARCHAR || ':' || flips::VARCHAR AS query_id, xor(qkey, {_signed('(' + mask + ')')}) AS qkey, 'perturbed' AS kind, flips FROM flipped)"""


def _dist(a: str = "key", b: str = "qkey") -> str:
    return f"bit_count(xor({a}, {b}))::INT"


def answers(source: str, k: int, **options) -> str:
    return f"{with_queries(source, **options)} SELECT query_id, key_id, key, {_dist()} AS dist FROM keys, queries WHERE {_dist()} <= {k}"


def _lookup(part) -> str:
    mask = signed(part.mask)
    return f"bit_count(xor(key, qkey) & ({mask})::BIGINT) <= {part.errors}"


def candidate_counts(source: str, k: int, variant: str, *, m: int = 64, prune: bool = False, r: int | None = None, **options) -> str:
    """Checks per query: with multiplicity over the parts, and distinct keys."""
    index = parts(m, k, variant, r=r)
    weight = f" AND abs(bit_count(key)::INT - bit_count(qkey)::INT) <= {k}" if prune else ""
    each = [f"({_lookup(p)})::INT" for p in index]
    any_ = " OR ".join(f"({_lookup(p)})" for p in index)
    return f"""{with_queries(source, m=m, **options)}, hit AS (SELECT query_id, {' + '.join(each)} AS n FROM keys, queries WHERE ({any_}){weight})
      SELECT q.query_id, coalesce(sum(n), 0)::BIGINT AS checks, count(n)::BIGINT AS distinct_candidates FROM queries q LEFT JOIN hit ON hit.query_id = q.query_id GROUP BY q.query_id"""


def first_pass(source: str, k: int, layout: str, *, perturbed: int) -> str:
    """Share of candidates that pass the 32-bit test, over all one-error lookups."""
    rows = []
    for p in parts(64, k, "one_error"):
        (s, n), = p.segments
        rest = f"xor(key, qkey)"
        low = f"({rest} & {2**s - 1})" if s else "0"
        top = 64 - s - n
        high = f"((({rest} >> {s + n}) & {2**top - 1}) << {s})" if top else "0"
        word = f"({low} | {high})"
        lo = f"({word} & 4294967295)"
        if layout == "split_xor" and 64 - n > 32:
            lo = f"xor({lo}, ({word} >> 32) & 4294967295)"
        rows.append(f"SELECT (bit_count({lo}) <= {k})::INT AS pass FROM keys, queries WHERE {_lookup(p)}")
    return f"{with_queries(source, perturbed=perturbed)} SELECT {k} AS k, '{layout}' AS layout, count(*)::BIGINT AS candidates, sum(pass)::BIGINT AS passed FROM ({' UNION ALL '.join(rows)})"


def directory(source: str, k: int) -> str:
    rows = []
    for p in parts(64, k, "one_error"):
        (s, n), = p.segments
        rows.append(f"SELECT {p.number} AS part, (key >> {s}) & {2**n - 1} AS config FROM dict" if s + n < 64 or n < 64 else "")
    return f"""WITH dict AS ({dictionary(source)}), p AS ({' UNION ALL '.join(rows)}), c AS (SELECT part, config, count(*) AS n FROM p GROUP BY 1, 2)
      SELECT part::INT AS part, config, (sum(n) OVER w - n)::BIGINT AS start, (sum(n) OVER w)::BIGINT AS stop FROM c WINDOW w AS (PARTITION BY part ORDER BY config ROWS UNBOUNDED PRECEDING)"""


def check_sums(source: str, ks: list[int], *, perturbed: int) -> str:
    """Sums of checks over all queries, for one-error lookups and for those cut by weight."""
    each = [
        f"SELECT {k} AS k, '{name}' AS method, count(*) AS queries, sum(checks)::BIGINT AS checks FROM ({candidate_counts(source, k, 'one_error', prune=prune, perturbed=perturbed)})"
        for k in ks for name, prune in (("original", False), ("weight_clusters", True))
    ]
    return " UNION ALL ".join(each)


def space_model(sizes: dict[str, int]) -> str:
    """Entries without their block and the unary directory, over 64 bits a key."""
    rows = ", ".join(f"('{s}', {n}::DOUBLE)" for s, n in sizes.items())
    return f"""WITH s(source, n) AS (VALUES {rows}), k AS (SELECT unnest(range(2, 10))::INT AS k),
      l AS (SELECT k, k // 2 + 1 AS b, unnest(range(0, k // 2 + 1)) AS i FROM k), z AS (SELECT k, b, 64 * (i + 1) // b - 64 * i // b AS len FROM l)
      SELECT source, k, any_value(b)::DOUBLE AS original, round(sum((64 - len + (2.0::DOUBLE ** len + n) / n) / 64), 4) AS compact FROM s, z GROUP BY source, k"""


def pairs(source: str, k: int) -> str:
    return f"WITH dict AS MATERIALIZED ({dictionary(source)}) SELECT a.key AS a, b.key AS b, {_dist('a.key', 'b.key')} AS dist FROM dict a JOIN dict b ON a.key < b.key WHERE {_dist('a.key', 'b.key')} <= {k}"


