"""Base relations of the experiments, each as a DataFrame and as DuckDB SQL over the given tables.

W1, W2, W2p: lineitem; W3: the star around lineitem; W4: documents with labels; W5: events; W6:
conversations. zipf(D, C, S), corr and anti are controlled: independent (or dependent) dimensions of
C values with Zipf exponent S, hashed from lineitem's key, so that both engines make the same values.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator, Sequence
from dataclasses import dataclass, replace

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from . import hashing

SLOTS = 4096


@dataclass(frozen=True)
class Relation:
    name: str
    dims: tuple[str, ...]
    load: Callable[[SparkSession, str], DataFrame]
    sql: str


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _columns(name: str, source: str, dims: Sequence[str]) -> Relation:
    return Relation(name, tuple(dims), lambda s, d: table(s, d, source).select(*dims), f"SELECT {', '.join(dims)} FROM {source}")


W1 = _columns("w1", "lineitem", ("l_returnflag", "l_linestatus", "l_linenumber", "l_discount", "l_tax"))
W2 = _columns("w2", "lineitem", (*W1.dims, "l_quantity", "l_suppkey"))
W2P = _columns("w2p", "lineitem", (*W2.dims, "l_partkey"))
W6 = _columns("w6", "conversations", ("role", "turn"))


def _star(spark: SparkSession, d: str) -> DataFrame:
    line = table(spark, d, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey", F.year("l_shipdate").cast("int").alias("ship_year"))
    orders = table(spark, d, "orders").select("o_orderkey", "o_custkey", "o_orderstatus", "o_orderpriority")
    customer = table(spark, d, "customer").select("c_custkey", "c_nationkey", "c_mktsegment")
    nation = table(spark, d, "nation")
    part = table(spark, d, "part").select("p_partkey", "p_brand", "p_type")
    supplier = table(spark, d, "supplier").select("s_suppkey", "s_nationkey")
    home = nation.select(F.col("n_nationkey").alias("c_nationkey"), F.col("n_name").alias("c_nation"), F.col("n_regionkey").alias("c_region"))
    away = nation.select(F.col("n_nationkey").alias("s_nationkey"), F.col("n_regionkey").alias("s_region"))
    joined = line.join(orders, line["l_orderkey"] == orders["o_orderkey"]).join(customer, F.col("o_custkey") == F.col("c_custkey")).join(home, "c_nationkey").join(part, F.col("l_partkey") == F.col("p_partkey")).join(supplier, F.col("l_suppkey") == F.col("s_suppkey")).join(away, "s_nationkey")
    return joined.select(*W3_DIMS)


W3_DIMS = ("o_orderstatus", "o_orderpriority", "c_mktsegment", "c_nation", "c_region", "p_brand", "p_type", "s_region", "ship_year")
W3 = Relation(
    "w3",
    W3_DIMS,
    _star,
    "SELECT o_orderstatus, o_orderpriority, c_mktsegment, hn.n_name AS c_nation, hn.n_regionkey AS c_region, p_brand, p_type, an.n_regionkey AS s_region, CAST(year(l_shipdate) AS INTEGER) AS ship_year "
    "FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation hn ON c_nationkey = hn.n_nationkey JOIN part ON l_partkey = p_partkey JOIN supplier ON l_suppkey = s_suppkey JOIN nation an ON s_nationkey = an.n_nationkey",
)


def length_band(n_chars: Column) -> Column:
    return F.when(n_chars < 200, 0).when(n_chars < 1000, 1).when(n_chars < 5000, 2).otherwise(3)


def _labelled(spark: SparkSession, d: str) -> DataFrame:
    docs = table(spark, d, "documents").select("doc_id", "lang", "source", "n_chars")
    labels = table(spark, d, "labels").select("doc_id", F.col("quality").cast("int").alias("quality"), F.col("toxic").cast("int").alias("toxic"))
    return docs.join(labels, "doc_id", "left").select("lang", "source", "quality", "toxic", length_band(F.col("n_chars")).alias("len_band"))


W4 = Relation(
    "w4",
    ("lang", "source", "quality", "toxic", "len_band"),
    _labelled,
    "SELECT lang, source, CAST(quality AS INTEGER) AS quality, CAST(toxic AS INTEGER) AS toxic, CAST(CASE WHEN n_chars < 200 THEN 0 WHEN n_chars < 1000 THEN 1 WHEN n_chars < 5000 THEN 2 ELSE 3 END AS INTEGER) AS len_band FROM documents LEFT JOIN labels USING (doc_id)",
)


def _events(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "events").select("event_type", "user_id", F.get_json_object("props", "$.k").cast("long").alias("k"), F.hour("ts").cast("int").alias("hour"))


W5 = Relation(
    "w5",
    ("event_type", "user_id", "k", "hour"),
    _events,
    "SELECT event_type, user_id, CAST(regexp_extract(props, '\"k\": *([0-9]+)', 1) AS BIGINT) AS k, CAST(hour(ts) AS INTEGER) AS hour FROM events",
)

# ---------------------------------------------------------------- controlled relations


def thresholds(c: int, s: float) -> list[int]:
    """For each value but the last, the first of 4096 slots that goes to a higher one; slots follow P(v) ~ 1 / (v + 1) ** s."""
    weights = [1 / (v + 1) ** s for v in range(c)]
    total, out, cdf, slot = sum(weights), [], 0.0, 0
    for v in range(c - 1):
        cdf += weights[v] / total
        while slot < SLOTS and cdf >= (slot + 0.5) / SLOTS:
            slot += 1
        out.append(slot)
    return out


def _key() -> Column:
    return F.concat_ws("-", "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey")


def _slot(salt: str | int) -> Column:
    text = F.md5(F.concat(_key(), F.lit(f":{salt}")))
    # 4096 slots are the last three of the first eight digits
    digits = [F.ascii(F.substring(text, at, 1)) for at in (6, 7, 8)]
    a, b, c = (x - F.when(x >= 97, 87).otherwise(48) for x in digits)
    return (a * 256 + b * 16 + c).cast("long")


def _slot_sql(salt: str | int) -> str:
    return f"(('0x' || substr(md5(concat_ws('-', l_orderkey, l_linenumber, l_partkey, l_suppkey) || ':{salt}'), 1, 8))::BIGINT % {SLOTS})"


def _value(slot: Column, c: int, s: float) -> Column:
    cuts = thresholds(c, s)
    if not cuts:
        return F.lit(0).cast("int")
    if len(cuts) <= 64:  # comparisons stay in generated code
        total = F.lit(0)
        for t in cuts:
            total = total + (slot >= t).cast("int")
        return total.cast("int")
    # one value for each slot, folded into a literal: a lookup, not a search
    values, v = [], 0
    for u in range(SLOTS):
        while v < len(cuts) and u >= cuts[v]:
            v += 1
        values.append(str(v))
    return F.get(F.split(F.lit(",".join(values)), ",").cast("array<int>"), slot.cast("int"))


def _value_sql(slot: str, c: int, s: float) -> str:
    cuts = thresholds(c, s)
    return "CAST(" + (" + ".join(f"CAST({slot} >= {t} AS INTEGER)" for t in cuts) or "0") + " AS INTEGER)"


def _controlled(name: str, d: int, slot: Callable[[int], Column], slot_sql: Callable[[int], str], cards: Sequence[int], s: float) -> Relation:
    dims = tuple(f"d{j + 1}" for j in range(d))
    # slots are columns of their own, so that each is computed once
    inner = ", ".join(f"{slot_sql(j)} AS u{j + 1}" for j in range(d))
    outer = ", ".join(f"{_value_sql(f'u{j + 1}', cards[j], s)} AS {dims[j]}" for j in range(d))

    def load(spark: SparkSession, sf: str) -> DataFrame:
        base = table(spark, sf, "lineitem").select(*[slot(j).alias(f"u{j + 1}") for j in range(d)])
        return base.select(*[_value(F.col(f"u{j + 1}"), cards[j], s).alias(dims[j]) for j in range(d)])

    return Relation(name, dims, load, f"SELECT {outer} FROM (SELECT {inner} FROM lineitem)")


def _hashed(lines: DataFrame, dims: Sequence[str], cards: Sequence[int], s: float) -> DataFrame:
    """Values of independent dimensions, as _slot and _value make them, by hashing many keys at once."""
    salts = [f":{j + 1}".encode() for j in range(len(dims))]
    value = [np.searchsorted(thresholds(c, s), np.arange(SLOTS), "right").astype(np.int32) for c in cards]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            keys = b.column(0).cast(pa.large_binary())
            ends = np.frombuffer(keys.buffers()[1], np.int64)[keys.offset : keys.offset + len(keys) + 1]
            data = np.frombuffer(keys.buffers()[2] or b"", np.uint8)
            slots = hashing.md5_slots(data, ends, salts)
            yield pa.RecordBatch.from_arrays([pa.array(v[u]) for v, u in zip(value, slots)], names=list(dims))

    return lines.select(_key().alias("key")).mapInArrow(run, ", ".join(f"{c} int" for c in dims))


def zipf(d: int, c: int | Sequence[int], s: float) -> Relation:
    """Independent dimensions; c is one cardinality or one for each dimension."""
    cards = [c] * d if isinstance(c, int) else list(c)
    made = _controlled(f"zipf_{d}_{c}_{s}", d, lambda j: _slot(j + 1), lambda j: _slot_sql(j + 1), cards, s)
    return replace(made, load=lambda spark, sf: _hashed(table(spark, sf, "lineitem"), made.dims, cards, s))


def correlated(d: int, c: int, s: float, percent: int = 80) -> Relation:
    """Best case: in so many percent of the tuples all dimensions take their value from one slot, so frequent values meet."""
    cut = SLOTS * percent // 100
    return _controlled(
        "corr",
        d,
        lambda j: F.when(_slot(f"r{j + 1}") < cut, _slot("all")).otherwise(_slot(j + 1)),
        lambda j: f"CASE WHEN {_slot_sql(f'r{j + 1}')} < {cut} THEN {_slot_sql('all')} ELSE {_slot_sql(j + 1)} END",
        [c] * d,
        s,
    )


def anticorrelated(d: int, c: int, s: float) -> Relation:
    """Worst case: where one half of the dimensions has frequent values, the other has rare ones."""
    return _controlled(
        "anti",
        d,
        lambda j: _slot("all") if j % 2 == 0 else F.lit(SLOTS - 1) - _slot("all"),
        lambda j: _slot_sql("all") if j % 2 == 0 else f"({SLOTS - 1} - {_slot_sql('all')})",
        [c] * d,
        s,
    )


RELATIONS = {r.name: r for r in (W1, W2, W2P, W3, W4, W5, W6)}
