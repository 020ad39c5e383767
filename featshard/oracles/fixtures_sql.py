"""The same training sets for DuckDB: text of CTEs ``pts`` (block_id, off, y) and ``cells``
(block_id, off, feature_id, x, y)."""

from __future__ import annotations

from featshard.functions.portable import hash32_duck
from featshard.sources.fixtures import BLOCKS, EVENT_TYPES, LINEITEM, STAR, WIDTH_CATEGORIES


def _keyed(source: str, key: str, order: list[str], blocks: int) -> str:
    return f"SELECT *, ({key} % {blocks})::INT AS block_id, (row_number() OVER (PARTITION BY {key} % {blocks} ORDER BY {', '.join(order)}) - 1)::INT AS off FROM ({source})"


def _ctes(keyed: str, y: str, feats: str, filter_: str = "") -> str:
    """feats: SQL of a select of (block_id, off, y, feature_id, x) from ``keyed``."""
    return (
        f"keyed AS MATERIALIZED ({keyed}), pts AS MATERIALIZED (SELECT block_id, off, {y} AS y FROM keyed), "
        f"cells AS MATERIALIZED (SELECT block_id, off, feature_id, sum(x) AS x, any_value(y) AS y FROM ({feats}) GROUP BY block_id, off, feature_id)"
    )


def docs(m: int = 1024, bigrams: bool = False, target: str = "en", blocks: int = BLOCKS) -> str:
    y = "CASE WHEN lang = 'en' THEN 1e0 ELSE -1e0 END" if target == "en" else "CASE lang WHEN 'de' THEN 0e0 WHEN 'en' THEN 1e0 WHEN 'es' THEN 2e0 ELSE 3e0 END"
    tokens = "list_filter(regexp_split_to_array(lower(text), '[^a-z0-9]+'), lambda t: t <> '')"
    keyed = _keyed("SELECT doc_id, text, lang FROM documents", "doc_id", ["doc_id"], blocks)
    term = "list_distinct(tok)"
    if bigrams:
        term = "list_distinct(list_concat(tok, list_transform(range(1, len(tok)), lambda i: tok[i] || ' ' || tok[i + 1])))"
    cut = f"SELECT block_id, off, lang, {tokens} AS tok FROM ({keyed})"
    cut = f"SELECT block_id, off, lang, {term} AS tok FROM ({cut})"
    feats = f"SELECT block_id, off, y, {hash32_duck('t')} % {m} AS feature_id, s AS x FROM (SELECT block_id, off, {y} AS y, unnest(tok) AS t, 1e0 / sqrt(len(tok)::DOUBLE) AS s FROM keyed)"
    return _ctes(cut, y, feats)


STAR_SQL = (
    "SELECT lineitem.*, month(l_shipdate) AS ship_month, o_orderpriority, o_orderstatus, c_mktsegment, c_nationkey, s_nationkey, p_brand, p_type, p_size "
    "FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN supplier ON l_suppkey = s_suppkey JOIN part ON l_partkey = p_partkey"
)


def _named(name: str, m: int) -> str:
    return f"{hash32_duck(f'''{chr(39)}{name}={chr(39)} || {name}::VARCHAR''')} % {m}"


def _each(y: str, feats: list[tuple[str, str]]) -> str:
    return " UNION ALL ".join(f"SELECT block_id, off, {y} AS y, {f} AS feature_id, {x} AS x FROM keyed" for f, x in feats)


def orders(m: int = 4096, blocks: int = BLOCKS) -> str:
    y = "CASE WHEN l_returnflag = 'R' OR o_orderpriority IN ('1-URGENT', '2-HIGH') THEN 1e0 ELSE -1e0 END"
    return _ctes(_keyed(STAR_SQL, "l_orderkey", LINEITEM, blocks), y, _each(y, [(_named(c, m), "1e0") for c in STAR]))


def width(m: int, blocks: int = BLOCKS) -> str:
    source = "SELECT *, strftime(l_shipdate, '%Y-%m-%d') AS l_shipdate_day, trunc(l_quantity / 10)::INT AS l_qty_class, round(l_discount * 100)::INT AS l_disc_class FROM lineitem"
    y = "CASE WHEN l_returnflag = 'R' OR l_linestatus = 'O' THEN 1e0 ELSE -1e0 END"
    numbers = [("l_quantity", "50e0"), ("l_extendedprice", "100000e0"), ("l_discount", "0.1e0"), ("l_tax", "0.1e0")]
    quoted = [(f"{hash32_duck(repr(n))} % {m}", f"{n} / {s}") for n, s in numbers]
    return _ctes(_keyed(source, "l_orderkey", LINEITEM, blocks), y, _each(y, quoted + [(_named(c, m), "1e0") for c in WIDTH_CATEGORIES]))


def xor(blocks: int = BLOCKS) -> str:
    a, b = "(l_quantity > 25)::INT", "(l_discount > 0.05e0)::INT"
    y = f"CASE WHEN {a} <> {b} THEN 1e0 ELSE -1e0 END"
    return _ctes(_keyed("SELECT * FROM lineitem", "l_orderkey", LINEITEM, blocks), y, _each(y, [(f"{a}::BIGINT", "1e0"), (f"({b} + 2)::BIGINT", "1e0")]))


def charge(blocks: int = BLOCKS) -> str:
    y = "l_extendedprice * (1e0 - l_discount) * (1e0 + l_tax) / 100000e0"
    feats = ["1e0", "l_quantity / 50e0", "l_extendedprice / 100000e0", "l_discount * 10e0", "l_tax * 10e0"]
    return _ctes(_keyed("SELECT * FROM lineitem", "l_orderkey", LINEITEM, blocks), y, _each(y, [(f"{i}::BIGINT", x) for i, x in enumerate(feats)]))


def embed(blocks: int = 8) -> str:
    feats = "SELECT block_id, off, label::DOUBLE AS y, i - 1 AS feature_id, embedding[i]::DOUBLE AS x FROM (SELECT *, unnest(range(1, len(embedding) + 1)) AS i FROM keyed)"
    return _ctes(_keyed("SELECT * FROM embeddings", "vec_id", ["vec_id"], blocks), "label::DOUBLE", feats)


def events(m: int = 256, blocks: int = BLOCKS) -> str:
    source = "SELECT event_id, event_type, value, hour(ts) AS hour, dayofweek(ts) + 1 AS dow, props->>'$.k' AS k FROM events"
    cases = " ".join(f"WHEN '{n}' THEN {i}e0" for i, n in enumerate(EVENT_TYPES))
    y = f"CASE event_type {cases} ELSE 0e0 END"
    feats = [(_named(c, m), "1e0") for c in ("hour", "dow", "k")] + [(f"{hash32_duck(repr('value'))} % {m}", "ln(1e0 + value)")]
    return _ctes(_keyed(source, "event_id", ["event_id"], blocks), y, _each(y, feats))
