"""The queries this engine registers, by name, with their SQL."""

from __future__ import annotations

from collections.abc import Callable, Sequence
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import sqlapi
from .functions import cells as cell_functions
from .operators import arraycube, bottomup, dense, encode, naive, prefixtree, query
from .operators.factorized import Coded, iceberg_cube, work_report
from .plans import costs, lattice, majors
from .plans.spec import CubeSpec, variant
from .plans.sqltext import cube_sql, grouping_sets_sql
from .sources.relations import RELATIONS, W1, W2, W4, W5, W6, Relation, anticorrelated, correlated, table, zipf
from .sources.work import WorkTables, free_exchanges, shared_folder
from .streaming import cubes as streams

Query = Callable[[SparkSession, str], DataFrame]

_QUERIES: dict[str, Query] = {}
_SQL: dict[str, str] = {}

#: Thresholds of the relations in the queries; at sf0.01 they keep the share of tuples that the experiments have.
SUPPORT = {"w1": 60, "w2": 60, "w2p": 60, "w3": 100, "w4": 5, "w5": 10, "w6": 20}


def _add(name: str, run: Query, sql: str | None = None) -> None:
    if name in _QUERIES:
        raise ValueError(f"{name} is there already")
    _QUERIES[name] = run
    if sql is not None:
        _SQL[name] = sql


def _cube(name: str, r: Relation, min_sup: int, method: Callable[..., DataFrame], **options) -> None:
    spec = CubeSpec(r.dims, min_sup)
    _add(name, lambda s, d: method(r.load(s, d), spec, **options), cube_sql(r.sql, r.dims, min_sup))


# ---------------------------------------------------------------- the method, its versions, the baselines

for _name, _r in RELATIONS.items():
    _cube(f"fact_cube_{_name}", _r, SUPPORT[_name], iceberg_cube)
for _r in (W1, W4):
    _cube(f"fact_full_cube_{_r.name}", _r, 1, iceberg_cube)

ZIPF5 = zipf(5, 10, 1)
for _key, _version in (("v10", "v1.0"), ("v12", "v1.2"), ("v121", "v1.21"), ("v122", "v1.22"), ("v13", "v1.3"), ("marginal", "marginal"), ("sparse_only", "sparse_only"), ("minor_mass", "minor_mass"), ("skip", "skip")):
    for _r, _m in ((W2, 600), (W5, 10), (ZIPF5, 60)):
        _cube(f"fact_{_key}_{'zipf' if _r is ZIPF5 else _r.name}", _r, _m, iceberg_cube, version=_version)
_cube("fact_table_16_w1", W1, 60, iceberg_cube, table_limit=16)
_cube("fact_levels_w5", W5, 10, iceberg_cube, table_limit=8, local_rows=500)
_cube("fact_uncompressed_w5", W5, 10, iceberg_cube, compress=False)
_cube("fact_other_weight_w5", W5, 10, iceberg_cube, version=variant("v1.3").__class__("count", weight=lambda count, before, tuples, majors_: count * 1.0))
for _s in (0, 1, 2, 3, 5):
    _cube(f"fact_zipf_s{_s}", zipf(7, 10, _s), 60, iceberg_cube)
_cube("fact_corr", correlated(6, 10, 1), 60, iceberg_cube)
_cube("fact_anti", anticorrelated(6, 10, 2), 60, iceberg_cube)
for _key, _method in (("naive", naive.hash_cube), ("native", naive.native_cube), ("union", naive.cuboid_union), ("array", arraycube.cube), ("bottomup", bottomup.cube), ("prefixtree", prefixtree.cube)):
    for _r in (W1, W4, W5):
        _cube(f"{_key}_{_r.name}", _r, SUPPORT[_r.name], _method)
for _r in (RELATIONS["w2"], RELATIONS["w3"]):  # beside the method's own runs
    _cube(f"native_{_r.name}", _r, SUPPORT[_r.name], naive.native_cube_by_steps)
for _s in (0, 2):
    _cube(f"native_zipf_s{_s}", zipf(7, 10, _s), 60, naive.native_cube)
_cube("bottomup_full_w1", W1, 1, bottomup.cube)
_cube("bottomup_by_cardinality_w5", W5, 10, bottomup.cube, dim_order=("user_id", "k", "hour", "event_type"))
_cube("prefixtree_unpruned_w5", W5, 10, prefixtree.cube, star=False, prune=False)
_cube("array_chunks_w1", W1, 60, arraycube.cube, chunk_cells=2000)

# ---------------------------------------------------------------- experiments: cells for each value of a parameter


#: A prime below 2 ** 31 and the base of the cells' hash in both engines; dimensions of the experiments are whole numbers.
_PRIME, _BASE = 2147483647, 409


def _cell_hash(dims: Sequence[str]) -> Column:
    h = F.col("gid") + 1
    for d in dims:
        h = (h * _BASE + F.coalesce(F.col(d).cast("long"), F.lit(-1)) + 2) % _PRIME
    return h * F.col("cnt") % _PRIME


def _cell_hash_sql(dims: Sequence[str]) -> str:
    h = "(gid + 1)"
    for d in dims:
        h = f"(({h} * {_BASE} + coalesce(CAST({d} AS BIGINT), -1) + 2) % {_PRIME})"
    return f"{h} * cnt % {_PRIME}"


def _digest(cells: DataFrame, parameter: str, p: float | str, dims: Sequence[str]) -> DataFrame:
    """One row for a whole cube: its cells, their counts' sum, and a sum of hashes of all cells with their counts."""
    value = F.lit(p if isinstance(p, str) else float(p)).alias(parameter)
    return cells.agg(value, F.count(F.lit(1)).alias("cells"), F.sum("cnt").cast("long").alias("covered"), F.sum(_cell_hash(dims)).cast("long").alias("digest"))


def _digest_sql(r: Relation, m: int, parameter: str, p: float | str) -> str:
    value = f"'{p}'" if isinstance(p, str) else f"CAST({float(p)} AS DOUBLE)"
    return f"SELECT {value} AS {parameter}, CAST(count(*) AS BIGINT) AS cells, CAST(sum(cnt) AS BIGINT) AS covered, CAST(sum({_cell_hash_sql(r.dims)}) AS BIGINT) AS digest FROM ({cube_sql(r.sql, r.dims, m)})"


def _sweep(name: str, parameter: str, runs: Sequence[tuple[float, Relation, int]], method: Callable[..., DataFrame] = iceberg_cube) -> None:
    """A cube for each value of a parameter. Relations of several points are made once."""

    def run(s: SparkSession, d: str) -> DataFrame:
        tables, made, parts = WorkTables(s), {}, []
        for p, r, m in runs:
            if r.name not in made:
                made[r.name] = tables.keep(r.load(s, d))
            parts.append(_digest(method(made[r.name], CubeSpec(r.dims, m)), parameter, p, r.dims))
        return reduce(DataFrame.unionByName, parts)

    _add(name, run, " UNION ALL ".join(_digest_sql(r, m, parameter, p) for p, r, m in runs))


#: Cardinalities of the mixed relation: its range is given, the values between are ours.
MIXED = (25, 50, 75, 100, 150, 200, 250, 300, 400)
_SKEWS = (0, 0.5, 1, 1.5, 2, 3, 4, 5)
_Z10 = zipf(10, 10, 0)
# every point of SURVEY 2.7; thresholds are scaled to the 60,000 tuples of sf0.01. Long sweeps are dealt over several queries.
_sweep("exp_full_cube", "cardinality", [(5, zipf(5, 5, 0), 1)])
_sweep("exp_full_vs_cardinality", "cardinality", [(c, zipf(5, c, 0), 1) for c in (5, 10, 15)])
_sweep("exp_full_vs_cardinality_high", "cardinality", [(c, zipf(5, c, 0), 1) for c in (20, 30)])
_sweep("exp_full_vs_dims", "dims", [(d, zipf(d, 10, 0), 1) for d in (3, 4, 5)])
_sweep("exp_full_vs_dims_high", "dims", [(d, zipf(d, 10, 0), 1) for d in (6, 7)])
_sweep("exp_iceberg_vs_cardinality", "cardinality", [(c, zipf(7, c, 0), 6) for c in (5, 10, 25)])
_sweep("exp_iceberg_vs_cardinality_high", "cardinality", [(c, zipf(7, c, 0), 6) for c in (50, 100, 200)])
_sweep("exp_iceberg_vs_cardinality_m60", "cardinality", [(c, zipf(7, c, 0), 60) for c in (5, 10, 25)])
_sweep("exp_iceberg_vs_cardinality_m60_high", "cardinality", [(c, zipf(7, c, 0), 60) for c in (50, 100, 200)])
_sweep("exp_iceberg_vs_min_sup", "min_sup", [(m, _Z10, m) for m in (30, 60)])
_sweep("exp_iceberg_vs_min_sup_middle", "min_sup", [(12, _Z10, 12)])
_sweep("exp_iceberg_vs_min_sup_low", "min_sup", [(m, _Z10, m) for m in (3, 6)])
_sweep("exp_iceberg_vs_dims", "dims", [(d, zipf(d, 100, 1), 60) for d in (3, 4, 5, 6)])
_sweep("exp_iceberg_vs_dims_high", "dims", [(d, zipf(d, 100, 1), 60) for d in (7, 8)])
_sweep("exp_iceberg_vs_dims_highest", "dims", [(d, zipf(d, 100, 1), 60) for d in (9, 10)])
for _part, _some in (("low", _SKEWS[:2]), ("", _SKEWS[2:4]), ("high", _SKEWS[4:6]), ("highest", _SKEWS[6:])):
    _sweep("exp_skew" + (_part and f"_{_part}"), "exponent", [(s, zipf(10, 10, s), 6) for s in _some])
    _sweep("exp_mixed_skew" + (_part and f"_{_part}"), "exponent", [(s, zipf(9, MIXED, s), 60) for s in _some])
_sweep("exp_bottomup_vs_cardinality", "cardinality", [(c, zipf(5, c, 0), 6) for c in (5, 25)], bottomup.cube)
_sweep("exp_prefixtree_vs_cardinality", "cardinality", [(c, zipf(5, c, 0), 6) for c in (5, 25)], prefixtree.cube)
_sweep("exp_array_vs_cardinality", "cardinality", [(c, zipf(5, c, 0), 1) for c in (5, 10)], arraycube.cube)

ZMIXED = zipf(9, MIXED, 1)
VERSIONS = ("v1.0", "v1.2", "v1.21", "v1.22", "v1.3")
for _v in VERSIONS:  # the versions on the mixed relation, each by the whole engine
    _add(f"exp_versions_{_v.replace('.', '')}", lambda s, d, v=_v: _digest(iceberg_cube(ZMIXED.load(s, d), CubeSpec(ZMIXED.dims, 60), v), "version", v, ZMIXED.dims), _digest_sql(ZMIXED, 60, "version", _v))


def _versions(s: SparkSession, d: str) -> DataFrame:
    """Work of each version on the mixed, skewed relation: calls below the root, levels, values looked at and table cells, all calls of a version in one job. The cells are the same for all.

    Versions share the codes, and run one after the other: the exchange of one goes before the next."""
    tables, spec = WorkTables(s), CubeSpec(ZMIXED.dims, 60)
    base = tables.keep(ZMIXED.load(s, d))
    coded, parts = Coded(base, spec, tables), []
    for v in VERSIONS:
        report = tables.keep(work_report(base, spec, v, coded=coded))
        free_exchanges(s)
        calls = F.sum(F.when(F.col("depth") > 0, F.col("calls"))).alias("calls")
        parts.append(report.agg(F.lit(v).alias("version"), F.sum("cells").alias("cells"), calls, F.count(F.lit(1)).alias("levels"), F.sum("touches").alias("touches"), F.sum("table_cells").alias("table_cells")))
    return reduce(DataFrame.unionByName, parts)


_add("exp_versions_work", _versions)

# ---------------------------------------------------------------- stages

_DIM_COUNTS = " UNION ALL ".join(f"SELECT '{d}' AS dim, CAST({d} AS VARCHAR) AS value, CAST(count(*) AS BIGINT) AS cnt FROM ({{base}}) GROUP BY 2 HAVING count(*) >= {{m}}" for d in W5.dims)
_COUNTS5 = _DIM_COUNTS.format(base=W5.sql, m=50)
_add("count_and_sort_w5", lambda s, d: encode.count_and_sort(W5.load(s, d), W5.dims, 50), f"SELECT dim, value, cnt, CAST(row_number() OVER (PARTITION BY dim ORDER BY cnt DESC, value ASC NULLS FIRST) AS BIGINT) AS rank FROM ({_COUNTS5})")
_add("compress_w5", lambda s, d: encode.compress(W5.load(s, d)), f"SELECT {', '.join(W5.dims)}, CAST(count(*) AS BIGINT) AS w FROM ({W5.sql}) GROUP BY ALL")


def _example(s: SparkSession, _: str) -> DataFrame:
    rows = s.createDataFrame(list(enumerate((1, 2, 1, 1, 2, 4, 3, 2, 2), 1)), "id long, value int")
    return encode.shared_array(rows, "id", "value", 2).select("cnt", "value", "offset", F.array_join(F.transform("tuples", lambda x: x.cast("string")), " ").alias("tuples"))


_add("shared_array_example", _example, "SELECT * FROM (VALUES (CAST(4 AS BIGINT), CAST(2 AS INTEGER), CAST(3 AS BIGINT), '2 5 8 9'), (3, 1, 0, '1 3 4')) AS t(cnt, value, \"offset\", tuples)")


def _split_sql(r: Relation, m: int, mc: Sequence[int]) -> str:
    """The cube with a column `minors`: how many values of a cell are not among the mc most frequent ones of their dimension (of equal counts, the lowest)."""
    n = len(r.dims)
    tops = ", ".join(f"t{i} AS (SELECT {d} AS v FROM (SELECT {d}, row_number() OVER (ORDER BY count(*) DESC, {d} ASC NULLS FIRST) AS place FROM base GROUP BY {d}) WHERE place <= {c})" for i, (d, c) in enumerate(zip(r.dims, mc)))
    stars = " + ".join(f"((gid >> {n - 1 - i}) % 2 = 0 AND t{i}.v IS NULL AND NOT ({d} IS NULL AND EXISTS (SELECT 1 FROM t{i} x WHERE x.v IS NULL)))::INT" for i, d in enumerate(r.dims))
    joins = " ".join(f"LEFT JOIN t{i} ON c.{d} = t{i}.v" for i, d in enumerate(r.dims))
    return f"WITH base AS ({r.sql}), {tops}, cells AS ({cube_sql('SELECT * FROM base', r.dims, m)}) SELECT c.*, {stars} AS minors FROM cells c {joins}"


#: Majors given by number, so that both halves of the cube are far from empty.
_MC1, _MC5 = (2, 1, 4, 6, 3), (3, 12, 5, 8)
for _r, _mc in ((W1, _MC1), (W5, _MC5)):
    _columns = ", ".join((*_r.dims, "gid", "cnt"))
    for _half, _which in (("dense", "= 0"), ("sparse", "> 0")):
        _add(f"{_half}_cells_{_r.name}", lambda s, d, r=_r, mc=_mc, half=_half: iceberg_cube(r.load(s, d), CubeSpec(r.dims, SUPPORT[r.name]), majors_of_root=list(mc), parts=half), f"SELECT {_columns} FROM ({_split_sql(_r, SUPPORT[_r.name], _mc)}) WHERE minors {_which}")
_cube("fact_all_sparse_w5", W5, 10, iceberg_cube, version="sparse_only")
_cube("fact_ids_w5", W5, 10, iceberg_cube, carry="ids", majors_of_root=list(_MC5))
_cube("fact_unmasked_w5", W5, 10, iceberg_cube, masking=False, majors_of_root=list(_MC5))


def _chosen(s: SparkSession, d: str) -> DataFrame:
    """Majors of each dimension at the root, for a small table."""
    coded = Coded(W5.load(s, d), CubeSpec(W5.dims, 10), WorkTables(s))
    v = variant("v1.0").with_limit(MAJOR_CELLS)
    mc = majors.select(coded.heads(MAJOR_CELLS), coded.tuples, v)
    return s.createDataFrame([(dim, m, sum(c[:m])) for dim, m, c in zip(W5.dims, mc, coded.heads(MAJOR_CELLS))], "dim string, majors long, tuples long")


#: Cells of the table in the queries that show the choice of majors.
MAJOR_CELLS = 4096


def _greedy_sql(counts: str, tuples: str, limit: int, factor: float) -> str:
    """The greedy choice in SQL. counts: (call, dim, cnt, rank); tuples: (call, tuples). A value's turn is the least weight on the way to it; the first that does not fit ends its call."""
    weight = f"cnt / (1 + (sum(cnt) OVER w - cnt) / tuples::DOUBLE) * rank * CASE WHEN rank = 1 THEN {factor} ELSE 1 END"
    return (
        f"WITH weighed AS (SELECT *, {weight} AS weight FROM ({counts}) JOIN ({tuples}) USING (call) WINDOW w AS (PARTITION BY call, dim ORDER BY rank)), "
        "turns AS (SELECT *, min(weight) OVER (PARTITION BY call, dim ORDER BY rank) AS turn FROM weighed), "
        "sizes AS (SELECT *, round(exp(sum(ln((rank + 1) / rank::DOUBLE)) OVER (PARTITION BY call ORDER BY turn DESC, dim, rank ROWS UNBOUNDED PRECEDING))) AS size FROM turns), "
        f"chosen AS (SELECT *, bool_and(size <= greatest(1, {limit})) OVER (PARTITION BY call ORDER BY turn DESC, dim, rank ROWS UNBOUNDED PRECEDING) AS major FROM sizes) "
    )


_RANKED5 = " UNION ALL ".join(f"SELECT 0 AS call, {i} AS dim, count(*) AS cnt, row_number() OVER (ORDER BY count(*) DESC, {d}) AS rank FROM ({W5.sql}) GROUP BY {d} HAVING count(*) >= 10" for i, d in enumerate(W5.dims))
_NAMES5 = "CASE dim " + " ".join(f"WHEN {i} THEN '{d}'" for i, d in enumerate(W5.dims)) + " END"
_add("major_values_w5", _chosen, _greedy_sql(_RANKED5, f"SELECT 0 AS call, count(*) AS tuples FROM ({W5.sql})", MAJOR_CELLS, 1.0) + f"SELECT {_NAMES5} AS dim, CAST(count(*) FILTER (major) AS BIGINT) AS majors, CAST(coalesce(sum(cnt) FILTER (major), 0) AS BIGINT) AS tuples FROM chosen GROUP BY 1")


def _dictionary(s: SparkSession, d: str) -> DataFrame:
    """The scalable ranking, by range partitions: counts in the order of codes."""
    tables = WorkTables(s)
    return encode.with_codes(tables.keep(encode.dictionary(W5.load(s, d), "user_id", 10))).select(F.col("code").cast("long").alias("code"), "cnt")


_add("dictionary_w5", _dictionary, f"SELECT CAST(row_number() OVER (ORDER BY cnt DESC, user_id) AS BIGINT) AS code, cnt FROM (SELECT user_id, CAST(count(*) AS BIGINT) AS cnt FROM ({W5.sql}) GROUP BY 1 HAVING count(*) >= 10)")


def _select_all(s: SparkSession, d: str) -> DataFrame:
    """Majors of many calls in one job: each hour of events is a call."""
    rows = W5.load(s, d)
    pairs = F.explode(F.array(*[F.struct(F.lit(i).alias("dim"), F.col(c).cast("string").alias("code")) for i, c in enumerate(W5.dims[:3])])).alias("p")
    counts = rows.select(F.col("hour").alias("call"), pairs).groupBy("call", "p.dim", "p.code").agg(F.count(F.lit(1)).alias("cnt")).filter("cnt >= 3")
    ranked = counts.withColumn("rank", F.row_number().over(Window.partitionBy("call", "dim").orderBy(F.desc("cnt"), "code")))
    chosen = majors.select_all(ranked, rows.groupBy(F.col("hour").alias("call")).agg(F.count(F.lit(1)).alias("tuples")), "v1.3")
    return chosen.groupBy("call", "dim").agg(F.sum(F.col("major").cast("long")).alias("majors"), F.count(F.lit(1)).alias("values"))


_RANKED_HOURS = " UNION ALL ".join(f"SELECT hour AS call, {i} AS dim, count(*) AS cnt, row_number() OVER (PARTITION BY hour ORDER BY count(*) DESC, CAST({d} AS VARCHAR)) AS rank FROM ({W5.sql}) GROUP BY hour, {d} HAVING count(*) >= 3" for i, d in enumerate(W5.dims[:3]))
_add("select_all_w5", _select_all, _greedy_sql(_RANKED_HOURS, f"SELECT hour AS call, count(*) AS tuples FROM ({W5.sql}) GROUP BY 1", "least(greatest(tuples, 64), 65536)", 0.5) + "SELECT call, CAST(dim AS INTEGER) AS dim, CAST(count(*) FILTER (major) AS BIGINT) AS majors, CAST(count(*) AS BIGINT) AS values FROM chosen GROUP BY 1, 2")

# ---------------------------------------------------------------- lattice

#: Nodes are counted over the first dimensions of lineitem's relation, with these majors.
_SYMBOLS = "(VALUES ('M'), ('I'), ('*'))"


def _node_tuples(s: SparkSession, d: str, mc: Sequence[int]) -> DataFrame:
    dims = W1.dims[: len(mc)]
    coded = Coded(W1.load(s, d).select(*dims), CubeSpec(dims, 1), WorkTables(s))
    return lattice.node_tuples(coded.rows, mc)


def _nodes_sql(mc: Sequence[int]) -> str:
    """(node, tuples) of all nodes: a tuple is in a node if it has, in each dimension without a star, a value of the node's kind."""
    dims = list(enumerate(W1.dims[: len(mc)]))
    places = ", ".join(f"p{i} AS (SELECT {x} AS v, row_number() OVER (ORDER BY sum(n) DESC, {x} ASC NULLS FIRST) AS place FROM combos GROUP BY {x})" for i, x in dims)
    kinds = ", ".join(f"CASE WHEN p{i}.place <= {mc[i]} THEN 'M' ELSE 'I' END AS s{i}" for i, _ in dims)
    joins = " ".join(f"JOIN p{i} ON c.{x} IS NOT DISTINCT FROM p{i}.v" for i, x in dims)
    fits = " AND ".join(f"(x{i}.s = '*' OR x{i}.s = s{i})" for i, _ in dims)
    grid = " CROSS JOIN ".join(f"{_SYMBOLS} x{i}(s)" for i, _ in dims)
    node = " || ".join(f"x{i}.s" for i, _ in dims)
    return (
        f"WITH combos AS (SELECT {', '.join(x for _, x in dims)}, count(*) AS n FROM lineitem GROUP BY ALL), {places}, marked AS (SELECT n, {kinds} FROM combos c {joins}), "
        f"nodes AS (SELECT {node} AS node, CAST(coalesce(sum(n), 0) AS BIGINT) AS tuples FROM {grid} LEFT JOIN marked ON {fits} GROUP BY 1) "
    )


_add("lattice_nodes_3", lambda s, d: lattice.with_tuples(lattice.lattice_nodes(s, 3), _node_tuples(s, d, _MC1[:3])), _nodes_sql(_MC1[:3]) + "SELECT node, tuples FROM nodes")


def _by_subspace(s: SparkSession, d: str, patterns: list[lattice.Pattern], mc: Sequence[int]) -> DataFrame:
    """Nodes and tuples of each subspace of a partition; nodes that are not matched once are left out."""
    covered = lattice.covered(lattice.lattice_nodes(s, len(mc)), patterns).filter("times = 1")
    return lattice.with_tuples(covered, _node_tuples(s, d, mc)).groupBy("subspace").agg(F.count(F.lit(1)).alias("nodes"), F.sum("tuples").alias("tuples"))


def _partition(name: str, patterns: list[lattice.Pattern], subspace: str) -> None:
    mc = _MC1[: len(patterns[0])]
    _add(name, lambda s, d: _by_subspace(s, d, patterns, mc), _nodes_sql(mc) + f"SELECT CAST({subspace} AS INTEGER) AS subspace, CAST(count(*) AS BIGINT) AS nodes, CAST(sum(tuples) AS BIGINT) AS tuples FROM nodes GROUP BY 1")


for _d in (3, 4, 5):
    _partition(f"ordered_partition_{_d}", lattice.ordered_partition(_d), "strpos(node, 'I')")
_partition("cyclic_partition_3", lattice.cyclic3(), "CASE WHEN node = 'III' THEN 4 WHEN node NOT LIKE '%I%' THEN 0 WHEN node LIKE 'I_%' AND node[2] <> 'I' THEN 1 WHEN node LIKE '_I%' AND node[3] <> 'I' THEN 2 ELSE 3 END")


def _reordered(s: SparkSession, d: str) -> DataFrame:
    patterns = lattice.reordered_partition(3, (1, 0, 2), (1,))
    rows = [(k, " ".join(p), lattice.subspace_dims(p)) for k, p in enumerate(patterns)]
    return s.createDataFrame(rows, "subspace int, pattern string, dims int").join(_by_subspace(s, d, patterns, (_MC1[0], 0, _MC1[2])), "subspace")


_add(
    "reordered_partition_3",
    _reordered,
    _nodes_sql((_MC1[0], 0, _MC1[2]))
    + "SELECT subspace, pattern, dims, CAST(count(*) AS BIGINT) AS nodes, CAST(sum(tuples) AS BIGINT) AS tuples FROM (VALUES (0, 'M* * M*', 2), (1, 'MI* I MI*', 3), (2, 'I * MI*', 2), (3, 'M* * I', 2)) AS t(subspace, pattern, dims) "
    "JOIN nodes ON node[2] <> 'M' AND subspace = CASE WHEN node[2] = 'I' THEN 1 WHEN node[1] = 'I' THEN 2 WHEN node[3] = 'I' THEN 3 ELSE 0 END GROUP BY ALL",
)
#: A parent by its rule: without the last dimension kept, with the last one given up, with the first one given up (bits: the first dimension is the highest).
_PARENTS = {
    "bottom_up": ("(SELECT c - min(1 << b) FROM range(4) x(b) WHERE (c >> b) % 2 = 1)", "c > 0"),
    "top_down": ("(SELECT c + max(1 << b) FROM range(4) x(b) WHERE (c >> b) % 2 = 0)", "c < 15"),
    "integrated": ("(SELECT c + min(1 << b) FROM range(4) x(b) WHERE (c >> b) % 2 = 0)", "c < 15"),
}
def _cells_sql(dims: Sequence[str]) -> str:
    """(gid, cells) of each cuboid of lineitem."""
    names = ", ".join(dims)
    return f"SELECT gid, CAST(count(*) AS BIGINT) AS cells FROM (SELECT CAST(grouping({names}) AS BIGINT) AS gid FROM lineitem GROUP BY CUBE({names})) GROUP BY 1"


for _kind, (_parent, _which) in _PARENTS.items():
    _add(
        f"lattice_tree_{_kind}",
        lambda s, d, k=_kind: lattice.sized_tree(W1.load(s, d), W1.dims[:4], k),
        f"WITH cells AS ({_cells_sql(W1.dims[:4])}), edges AS (SELECT CAST({_parent} AS BIGINT) AS parent, CAST(c AS BIGINT) AS child FROM (SELECT CAST(c AS INTEGER) AS c FROM range(16) t(c)) WHERE {_which}) "
        "SELECT parent, child, p.cells AS parent_cells, x.cells AS child_cells FROM edges JOIN cells p ON p.gid = 15 - parent JOIN cells x ON x.gid = 15 - child",
    )


def _contributing(s: SparkSession, d: str) -> DataFrame:
    """Cells of a tuple, and of the lattice, over the first dimensions of lineitem's relation with the values they have."""
    single = {r["gid"]: r["cells"] for r in lattice.cuboid_cells(W1.load(s, d), W1.dims).filter(F.bit_count("gid") == 4).collect()}
    cards = [single.get(31 ^ 1 << 4 - i, 0) for i in range(5)]
    return s.createDataFrame([(k, lattice.contributing_cells(k), lattice.lattice_size(cards[:k])) for k in range(1, 6)], "d int, cells long, lattice long")


_add("contributing_cells", _contributing, " UNION ALL ".join(f"SELECT CAST({k} AS INTEGER) AS d, CAST({2**k} AS BIGINT) AS cells, CAST({' * '.join(f'(SELECT count(*) + 1 FROM (SELECT DISTINCT {x} FROM lineitem))' for x in W1.dims[:k])} AS BIGINT) AS lattice" for k in range(1, 6)))


def _labelled_cells(s: SparkSession, d: str) -> DataFrame:
    """How many cells of the cube lie in each subspace, with the 20 most frequent values of a dimension as majors."""
    counts = encode.count_and_sort(W5.load(s, d), W5.dims, 10)
    classes = counts.select("dim", "value", F.when(F.col("rank") <= 20, "M").otherwise("I").alias("cls"))
    cells = naive.native_cube(W5.load(s, d), CubeSpec(W5.dims, 10))
    return lattice.cell_subspace(cells, W5.dims, classes).groupBy("subspace").agg(F.count(F.lit(1)).alias("cells"))


_TOP5 = " UNION ALL ".join(f"SELECT '{d}' AS dim, CAST({d} AS VARCHAR) AS value, row_number() OVER (ORDER BY count(*) DESC, CAST({d} AS VARCHAR) ASC NULLS FIRST) AS k FROM ({W5.sql}) GROUP BY {d}" for d in W5.dims)
_FIRST_MINOR = "CASE " + " ".join(f"WHEN (gid >> {3 - i}) % 2 = 0 AND NOT EXISTS (SELECT 1 FROM top WHERE dim = '{d}' AND k <= 20 AND value = CAST(c.{d} AS VARCHAR)) THEN {i + 1}" for i, d in enumerate(W5.dims)) + " ELSE 0 END"
_add("cells_by_subspace_w5", _labelled_cells, f"WITH top AS ({_TOP5}) SELECT CAST({_FIRST_MINOR} AS INTEGER) AS subspace, CAST(count(*) AS BIGINT) AS cells FROM ({cube_sql(W5.sql, W5.dims, 10)}) c GROUP BY 1")
_add("naive_matrix_w4", lambda s, d: lattice.naive_matrix(W4.load(s, d), W4.dims, 5), f"SELECT CAST(sum(cnt) / 32 AS BIGINT) AS tuples, CAST(32 AS BIGINT) AS row_sum, CAST(sum(cnt) AS BIGINT) AS ones, CAST(count(*) AS BIGINT) AS columns, CAST(count(*) FILTER (cnt < 5) AS BIGINT) AS useless FROM ({cube_sql(W4.sql, W4.dims, 1)})")
_CARDS1 = " UNION ALL ".join(f"SELECT {i} AS i, '{x}' AS dim, count(DISTINCT {x}) AS c FROM lineitem" for i, x in enumerate(W1.dims))
_add("array_scan_w1", lambda s, d: arraycube.scan_plan(W1.load(s, d), W1.dims, 2 ** 5), f"SELECT CAST(row_number() OVER (ORDER BY c, i) - 1 AS INTEGER) AS place, dim, CAST(c AS BIGINT) AS cardinality, CAST(1 AS BIGINT) AS length, CAST(coalesce(product(c) OVER (ORDER BY c, i ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 1) AS BIGINT) AS kept FROM ({_CARDS1})")


def _tree_plan(s: SparkSession, d: str) -> DataFrame:
    """The plan of the prefix tree over lineitem's relation, and the cells that each of its steps gives without a threshold."""
    rows = [(m, shared, sum(1 << 4 - e for e in range(5) if m >> e & 1)) for m, shared in prefixtree.plan(5)]
    return s.createDataFrame(rows, "removed long, shared int, gid long").join(lattice.cuboid_cells(W1.load(s, d), W1.dims), "gid").select("removed", "shared", "cells")


_add("prefix_tree_plan_5", _tree_plan, f"SELECT CAST(m AS BIGINT) AS removed, CAST((SELECT count(*) FROM range(5) x(e) WHERE m > 0 AND e < (SELECT max(b) FROM range(5) y(b) WHERE (m >> b) % 2 = 1) AND (m >> e) % 2 = 0) AS INTEGER) AS shared, cells FROM (SELECT CAST(m AS INTEGER) AS m FROM range(32) t(m)) JOIN ({_cells_sql(W1.dims)}) ON gid = {' + '.join(f'((m >> {e}) % 2) * {1 << 4 - e}' for e in range(5))}")

# ---------------------------------------------------------------- measures


def _rows(kinds: str, make: Callable[[SparkSession, str], list[tuple]]) -> Query:
    return lambda s, d: s.createDataFrame(make(s, d), kinds)


def _work(s: SparkSession, d: str) -> list[tuple]:
    coded = Coded(W1.load(s, d), CubeSpec(W1.dims, 60), WorkTables(s))
    sums = [sum(c[:m]) for c, m in zip(coded.heads(65536), _MC1)]
    actual = costs.actual_dense_work(coded.rows, _MC1)
    emitted = dense.collapse(dense.base_cells(coded.rows, _MC1), _MC1, 60).count()
    stats = costs.table_stats(costs.table_size(_MC1), emitted)
    return [(coded.tuples, costs.table_size(_MC1), float(costs.work_done(coded.tuples, sums)), float(actual), costs.naive_work(coded.tuples, len(_MC1)), float(costs.residual_work(coded.tuples, sums)), int(stats["emitted"]), int(stats["pruned"]), float(costs.selection_steps(_MC1, heap=False)))]


def _work_sql() -> str:
    held = {d: f"{d} IN (SELECT {d} FROM lineitem GROUP BY 1 ORDER BY count(*) DESC, 1 LIMIT {m})" for d, m in zip(W1.dims, _MC1)}
    sums = ", ".join(f"sum(({h})::INT) AS s{i}" for i, h in enumerate(held.values()))
    actual = " * ".join(f"(1 + ({h})::INT)" for h in held.values())
    done = "t * " + " * ".join(f"(1 + s{i} / t::DOUBLE)" for i in range(5))
    size = 1
    for m in _MC1:
        size *= m + 1
    emitted = f"(SELECT count(*) FROM ({_split_sql(W1, 60, _MC1)}) WHERE minors = 0)"
    return f"SELECT CAST(t AS BIGINT) AS tuples, CAST({size} AS BIGINT) AS table_size, round({done}, 3) AS work_done, CAST(actual AS DOUBLE) AS actual, CAST(t * 32 AS BIGINT) AS naive, round(t * 32 - {done}, 3) AS residual, CAST({emitted} AS BIGINT) AS emitted, CAST({size} - {emitted} AS BIGINT) AS pruned, CAST({5 * sum(_MC1)} AS DOUBLE) AS steps FROM (SELECT count(*) AS t, sum({actual}) AS actual, {sums} FROM lineitem)"


_add("work_w1", lambda s, d: _rows("tuples long, table_size long, work_done double, actual double, naive long, residual double, emitted long, pruned long, steps double", _work)(s, d).withColumn("work_done", F.round("work_done", 3)).withColumn("residual", F.round("residual", 3)), _work_sql())


def _memory(s: SparkSession, d: str) -> list[tuple]:
    """Memory of shared arrays over lineitem's relation: each level of the recursion has a list for its largest call."""
    distinct = W1.load(s, d).groupBy(*W1.dims).agg(F.count(F.lit(1)).alias("n"))
    calls = distinct.rollup(*W1.dims).agg(F.bit_count(F.grouping_id()).alias("stars"), F.sum("n").alias("n"))
    largest = [r["n"] for r in calls.groupBy("stars").agg(F.max("n").alias("n")).orderBy(F.desc("stars")).collect()]
    m = costs.memory_model(largest[0], len(W1.dims), [n / largest[0] for n in largest]) if largest else costs.memory_model(0, len(W1.dims), [])
    return [(round(m["lists"], 3), round(m["relative"], 6), m["on_disk"], float(m["base"]))]


_add(
    "memory_model",
    _rows("lists double, relative double, on_disk long, base double", _memory),
    f"SELECT CAST(sum(n) * 5 AS DOUBLE) AS lists, round(CAST(sum(n) AS DOUBLE) / max(n) + 1, 6) AS relative, CAST(max(n) * 7 AS BIGINT) AS on_disk, CAST(max(n) * 5 AS DOUBLE) AS base FROM (SELECT max(n) AS n FROM (SELECT grouping({', '.join(W1.dims)}) AS stars, count(*) AS n FROM lineitem GROUP BY ROLLUP({', '.join(W1.dims)})) GROUP BY stars)",
)
_add("density_w5", _rows("tuples long, space double, density double", lambda s, d: [(x["tuples"], float(x["space"]), float(x["density"])) for x in [costs.density(W5.load(s, d), W5.dims)]]), f"SELECT CAST(t AS BIGINT) AS tuples, CAST(c AS DOUBLE) AS space, CAST(t AS DOUBLE) / c AS density FROM (SELECT count(*) AS t, CAST({' * '.join(f'count(DISTINCT {x})' for x in W5.dims)} AS DOUBLE) AS c FROM ({W5.sql}))")
_add("cells_per_cuboid_w4", lambda s, d: costs.cells_per_cuboid(iceberg_cube(W4.load(s, d), CubeSpec(W4.dims, 5))), f"SELECT gid, CAST(count(*) AS BIGINT) AS cells, CAST(sum(cnt) AS BIGINT) AS covered FROM ({cube_sql(W4.sql, W4.dims, 5)}) GROUP BY gid")
_add("accuracy_w5", _rows("missing long, extra long, wrong long", lambda s, d: [tuple(costs.diff(iceberg_cube(W5.load(s, d), CubeSpec(W5.dims, 10)), naive.native_cube(W5.load(s, d), CubeSpec(W5.dims, 10)), W5.dims).values())]), "SELECT CAST(0 AS BIGINT) AS missing, CAST(0 AS BIGINT) AS extra, CAST(0 AS BIGINT) AS wrong")

# ---------------------------------------------------------------- using cubes

_C4 = cube_sql(W4.sql, W4.dims, 5)
_D4 = ", ".join(W4.dims)


def _on4(name: str, use: Callable[[DataFrame], DataFrame], sql: str) -> None:
    _add(name, lambda s, d: use(iceberg_cube(W4.load(s, d), CubeSpec(W4.dims, 5))), sql)


_on4("cell_lookup", lambda c: query.lookup(c, W4.dims, {"lang": "en", "quality": 1}), f"SELECT * FROM ({_C4}) WHERE gid = 11 AND lang = 'en' AND quality = 1")
_on4("slice", lambda c: query.slice_(c, W4.dims, "lang", "en"), f"SELECT * FROM ({_C4}) WHERE gid < 16 AND lang = 'en'")
_on4("dice", lambda c: query.dice(c, W4.dims, {"lang": ["en", "de"], "len_band": [2]}), f"SELECT * FROM ({_C4}) WHERE (gid >= 16 OR lang IN ('en', 'de')) AND (gid % 2 = 1 OR len_band = 2)")
_on4("rollup_path", lambda c: query.rollup_path(c, W4.dims, ["lang", "quality"]), f"SELECT * FROM ({_C4}) WHERE gid IN (11, 15, 31)")
_on4("drilldown", lambda c: query.drilldown(c, W4.dims, {"lang": "en"}, "len_band"), f"SELECT * FROM ({_C4}) WHERE gid = 14 AND lang = 'en'")
_on4("cuboid", lambda c: query.cuboid(c, W4.dims, ["lang", "toxic"]), f"SELECT * FROM ({_C4}) WHERE gid = 13")
_on4("top_k_cells_per_cuboid", lambda c: query.top_k_per_cuboid(c, W4.dims, 3), f"SELECT * FROM (SELECT *, CAST(row_number() OVER (PARTITION BY gid ORDER BY cnt DESC, {', '.join(f'{d} ASC NULLS FIRST' for d in W4.dims)}) AS BIGINT) AS place FROM ({_C4})) WHERE place <= 3")


def _parents_sql() -> str:
    """Each pair of a cell and a cell that gives up one of its values: equi-joins, one dimension after the other."""
    pairs = []
    for i, d in enumerate(W4.dims):
        bit = 1 << (4 - i)
        same = " AND ".join(f"p.{e} IS NOT DISTINCT FROM c.{e}" for e in W4.dims if e != d)
        pairs.append(f"SELECT p.*, '{d}' AS along, c.cnt AS child_cnt FROM cells p JOIN (SELECT *, gid + {bit} AS up FROM cells WHERE (gid >> {4 - i}) % 2 = 0) c ON p.gid = c.up AND {same}")
    return f"WITH cells AS ({_C4}), pairs AS ({' UNION ALL '.join(pairs)}) "


_on4("closed_cells", lambda c: query.closed_cells(c, W4.dims), f"SELECT * FROM ({_C4}) EXCEPT SELECT * FROM ({_parents_sql()} SELECT {_D4}, gid, cnt FROM pairs WHERE cnt = child_cnt)")
_on4("gradient_pairs", lambda c: query.gradient_pairs(c, W4.dims, 0.9), _parents_sql() + "SELECT * FROM pairs WHERE child_cnt >= 0.9 * cnt")
_add("cube_diff", lambda s, d: query.cube_diff(iceberg_cube(W4.load(s, d), CubeSpec(W4.dims, 5)), naive.native_cube(W4.load(s, d), CubeSpec(W4.dims, 20))), f"SELECT * FROM ({_C4}) EXCEPT ALL SELECT * FROM ({cube_sql(W4.sql, W4.dims, 20)})")
_add("cube_common", lambda s, d: query.cube_common(iceberg_cube(W4.load(s, d), CubeSpec(W4.dims, 5)), naive.native_cube(W4.load(s, d), CubeSpec(W4.dims, 20))), f"SELECT * FROM ({_C4}) INTERSECT SELECT * FROM ({cube_sql(W4.sql, W4.dims, 20)})")
_on4("share_of_cuboid", lambda c: query.share_of_total(c).select("gid", "cnt", "place", F.round("share", 9).alias("share")), f"SELECT gid, cnt, CAST(rank() OVER (PARTITION BY gid ORDER BY cnt DESC) AS BIGINT) AS place, round(CAST(cnt AS DOUBLE) / sum(cnt) OVER (PARTITION BY gid), 9) AS share FROM ({_C4})")
_on4("cell_labels", lambda c: c.select(cell_functions.cell_text(W4.dims).alias("cell"), "cnt"), "SELECT '(' || " + " || ',' || ".join(f"CASE WHEN (gid >> {4 - i}) % 2 = 1 THEN '*' ELSE coalesce(CAST({d} AS VARCHAR), 'null') END" for i, d in enumerate(W4.dims)) + f" || ')' AS cell, cnt FROM ({_C4})")
_M1 = CubeSpec(("l_returnflag", "l_linestatus", "l_linenumber"), 100)
_add(
    "measures_cube",
    lambda s, d: query.measures_cube(table(s, d, "lineitem"), _M1, {"quantity": F.sum(F.col("l_quantity").cast("long")).cast("long"), "least": F.min("l_extendedprice"), "most": F.max("l_extendedprice"), "orders": F.count_distinct("l_orderkey")}),
    cube_sql("SELECT * FROM lineitem", _M1.dims, 100, ", CAST(sum(CAST(l_quantity AS BIGINT)) AS BIGINT) AS quantity, min(l_extendedprice) AS \"least\", max(l_extendedprice) AS most, CAST(count(DISTINCT l_orderkey) AS BIGINT) AS orders"),
)
_SETS = (("lang", "source"), ("lang",), ("quality", "toxic"), ("len_band",), ())
_add("partial_cube", lambda s, d: query.partial_cube(W4.load(s, d), CubeSpec(W4.dims, 5), _SETS), grouping_sets_sql(W4.sql, W4.dims, _SETS, 5))
_add("sum_cube_w1", lambda s, d: query.sum_cube(table(s, d, "lineitem"), CubeSpec(("l_returnflag", "l_linestatus", "l_linenumber", "l_discount", "l_tax"), 2000), "l_quantity"), f"SELECT {', '.join(W1.dims)}, CAST(grouping({', '.join(W1.dims)}) AS BIGINT) AS gid, CAST(sum(CAST(l_quantity AS BIGINT)) AS BIGINT) AS total FROM lineitem GROUP BY CUBE({', '.join(W1.dims)}) HAVING sum(CAST(l_quantity AS BIGINT)) >= 2000")
_add("approximate_cube", lambda s, d: query.approximate_cube(table(s, d, "documents"), CubeSpec(("lang", "source"), 10), 25, F.col("doc_id")), "WITH sample AS (SELECT * FROM documents WHERE ('0x' || substr(md5(CAST(doc_id AS VARCHAR)), 1, 8))::BIGINT % 100 < 25) SELECT lang, source, CAST(grouping(lang, source) AS BIGINT) AS gid, CAST(round(count(*) * 100 / 25.0) AS BIGINT) AS cnt FROM sample GROUP BY CUBE(lang, source) HAVING round(count(*) * 100 / 25.0) >= 10")
_add("prefix_tree_nodes_w6", lambda s, d: prefixtree.tree(W6.load(s, d), W6.dims), f"SELECT role, turn, CAST(2 - bit_count(grouping(role, turn)) AS INTEGER) AS depth, CAST(count(*) AS BIGINT) AS cnt FROM ({W6.sql}) GROUP BY ROLLUP(role, turn)")

# ---------------------------------------------------------------- operators around it

_add("events_as_of", lambda s, d: query.events_as_of(table(s, d, "events").filter("event_type = 'error'").select("user_id", "ts", "event_id"), table(s, d, "events").filter("event_type = 'click'").select("user_id", "ts", F.col("event_id").alias("click")), "user_id", "ts").select("event_id", F.col("e_click").alias("click")), "SELECT e.event_id, c.event_id AS click FROM (SELECT * FROM events WHERE event_type = 'error') e ASOF LEFT JOIN (SELECT * FROM events WHERE event_type = 'click') c ON e.user_id = c.user_id AND e.ts >= c.ts")
_BANDS = [(0, 200, 0), (200, 1000, 1), (1000, 5000, 2), (5000, 1000000, 3)]
_add("range_join_bands", lambda s, d: query.in_intervals(table(s, d, "documents").select("doc_id", "n_chars"), "n_chars", s.createDataFrame(_BANDS, "lo long, hi long, band int"), 1000), f"SELECT doc_id, n_chars, band FROM documents JOIN (VALUES {', '.join(map(str, _BANDS))}) AS t(lo, hi, band) ON n_chars >= lo AND n_chars < hi")
_add("surviving_rows_w5", lambda s, d: query.surviving(W5.load(s, d), "user_id", 70).groupBy("event_type").agg(F.count(F.lit(1)).alias("n")), f"SELECT event_type, CAST(count(*) AS BIGINT) AS n FROM ({W5.sql}) WHERE user_id IN (SELECT user_id FROM ({W5.sql}) GROUP BY 1 HAVING count(*) >= 70) GROUP BY 1")
_add("pruned_values_w5", lambda s, d: query.pruned_values(W5.load(s, d), "user_id", 70), f"SELECT user_id FROM ({W5.sql}) GROUP BY 1 HAVING count(*) < 70")
_add("hosts_cube", lambda s, d: naive.native_cube(table(s, d, "pages").select(cell_functions.url_host(F.col("url")).alias("host")), CubeSpec(("host",), 2)), cube_sql("SELECT regexp_extract(url, '^[A-Za-z][A-Za-z0-9+.-]*://([^/?#:@]+)', 1) AS host FROM pages", ("host",), 2))
_add("embedding_signs_cube", lambda s, d: naive.native_cube(table(s, d, "embeddings").select("label", cell_functions.sign_bucket(F.col("embedding"), (0, 1, 2)).alias("signs")), CubeSpec(("label", "signs"), 5)), cube_sql("SELECT label, CAST((embedding[1] >= 0)::INT + 2 * (embedding[2] >= 0)::INT + 4 * (embedding[3] >= 0)::INT AS INTEGER) AS signs FROM embeddings", ("label", "signs"), 5))
_add("price_buckets", lambda s, d: table(s, d, "orders").select(cell_functions.width_bucket(F.col("o_totalprice"), 0, 500000, 10).alias("bucket"), cell_functions.edges_bucket(F.col("o_totalprice"), (1000, 50000, 200000)).alias("band")).groupBy("bucket", "band").agg(F.count(F.lit(1)).alias("n")), "SELECT CAST(CASE WHEN o_totalprice < 0 THEN 0 WHEN o_totalprice >= 500000 THEN 11 ELSE floor(o_totalprice * 10 / 500000) + 1 END AS INTEGER) AS bucket, CAST((o_totalprice >= 1000)::INT + (o_totalprice >= 50000)::INT + (o_totalprice >= 200000)::INT AS INTEGER) AS band, CAST(count(*) AS BIGINT) AS n FROM orders GROUP BY 1, 2")
_add("dimension_entropy", lambda s, d: W4.load(s, d).groupBy("lang").agg(F.round(cell_functions.entropy("source"), 6).alias("bits")), f"SELECT lang, round(entropy(source), 6) AS bits FROM ({W4.sql}) GROUP BY lang")

# ---------------------------------------------------------------- streams (run to the end of their input)


def _streamed(s: SparkSession, df: Callable[[DataFrame], DataFrame], d: str, mode: str) -> DataFrame:
    """The result of a stream over the events table, from a table in the shared folder."""
    import uuid

    root = f"{shared_folder(s)}/stream-{uuid.uuid4().hex[:10]}"
    source = s.readStream.schema(table(s, d, "events").schema).parquet(f"{d}/events*.parquet")
    out = df(source)

    def put(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{root}/out/{'all' if mode == 'complete' else f'batch={number}'}")

    out.writeStream.outputMode(mode).foreachBatch(put).option("checkpointLocation", f"{root}/checkpoint").trigger(availableNow=True).start().awaitTermination()
    return s.read.schema(out.schema).parquet(f"{root}/out/all" if mode == "complete" else f"{root}/out/*")


def _window_sql(slots: str) -> str:
    return f"SELECT w AS window_start, event_type, CAST(grouping(event_type) AS BIGINT) AS gid, CAST(count(*) AS BIGINT) AS cnt FROM (SELECT event_type, {slots} AS w FROM events) GROUP BY GROUPING SETS ((w, event_type), (w))"


def _zoneless(df: DataFrame, column: str) -> DataFrame:
    return df.withColumn(column, F.col(column).cast("timestamp_ntz"))


_DAYS = _window_sql("date_trunc('day', ts)")
_add("stream_cube_tumbling", lambda s, d: _zoneless(_streamed(s, lambda e: streams.windowed_cube(e, ["event_type"], "1 day"), d, "complete"), "window_start"), _DAYS)
_add("stream_cube_sliding", lambda s, d: _zoneless(_streamed(s, lambda e: streams.windowed_cube(e, ["event_type"], "2 days", "1 day"), d, "complete"), "window_start"), _window_sql("unnest([date_trunc('day', ts), date_trunc('day', ts) - INTERVAL 1 DAY])"))
_add(
    "stream_sessions",
    lambda s, d: _zoneless(_streamed(s, lambda e: streams.session_counts(e, "user_id", "6 hours", late="1 day"), d, "complete"), "session_start"),
    "SELECT user_id, min(ts) AS session_start, CAST(count(*) AS BIGINT) AS cnt FROM (SELECT *, sum(head) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s FROM (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 6 HOUR THEN 0 ELSE 1 END AS head FROM events)) GROUP BY user_id, s",
)


def _incremental(s: SparkSession, d: str) -> DataFrame:
    import uuid

    root = f"{shared_folder(s)}/stream-{uuid.uuid4().hex[:10]}"
    source = s.readStream.schema(table(s, d, "events").schema).parquet(f"{d}/events*.parquet")
    streams.incremental(source, ["event_type", "user_id"], f"{root}/state", f"{root}/checkpoint").awaitTermination()
    return streams.read_incremental(s, f"{root}/state", CubeSpec(("event_type", "user_id"), 10))


_add("stream_incremental", _incremental, cube_sql("SELECT event_type, user_id FROM events", ("event_type", "user_id"), 10))


def _running(s: SparkSession, d: str) -> DataFrame:
    """Counts of a stateful operator, as of the end of the stream: each batch writes the keys it changed."""
    updates = _streamed(s, lambda e: streams.running_counts(e, "user_id"), d, "update")
    return updates.groupBy(F.col("key").alias("user_id")).agg(F.max("cnt").alias("cnt"))


_add("stream_running_counts", _running, "SELECT user_id, CAST(count(*) AS BIGINT) AS cnt FROM events GROUP BY 1")
# with a watermark, and rows only for windows that no late event can change any more
_add("stream_cube_append", lambda s, d: _zoneless(_streamed(s, lambda e: streams.windowed_cube(e, ["event_type"], "1 day", late="1 day"), d, "append"), "window_start"), f"SELECT * FROM ({_DAYS}) WHERE window_start + INTERVAL 1 DAY <= (SELECT max(ts) FROM events) - INTERVAL 1 DAY")


def _compacted(s: SparkSession, d: str) -> DataFrame:
    import uuid

    root = f"{shared_folder(s)}/stream-{uuid.uuid4().hex[:10]}"
    source = s.readStream.schema(table(s, d, "events").schema).parquet(f"{d}/events*.parquet")
    streams.incremental(source, ["event_type", "user_id"], f"{root}/state", f"{root}/checkpoint").awaitTermination()
    streams.compact(s, f"{root}/state", f"{root}/whole", ["event_type", "user_id"])
    return streams.read_incremental(s, f"{root}/whole", CubeSpec(("event_type", "user_id"), 10))


_add("stream_compacted", _compacted, _SQL["stream_incremental"])

# ---------------------------------------------------------------- SQL text


def _by_view(s: SparkSession, d: str) -> DataFrame:
    W4.load(s, d).createOrReplaceTempView("labelled_documents")
    sqlapi.iceberg_cube(s, "labelled_documents", W4.dims, 5, "document_cells")
    return s.sql("SELECT lang, source, gid, cnt FROM document_cells WHERE gid % 8 = 7")


def _functions(s: SparkSession, text: str) -> DataFrame:
    sqlapi.register(s)
    return s.sql(text)


_add("sql_cube_view", _by_view, f"SELECT lang, source, gid, cnt FROM ({_C4}) WHERE gid % 8 = 7")
_add("sql_lattice_masks", lambda s, _: _functions(s, "SELECT gid, kept FROM lattice_masks(5)"), "SELECT CAST(m AS BIGINT) AS gid, CAST(5 - bit_count(m) AS INTEGER) AS kept FROM range(32) t(m)")
_add("sql_contributing_cells", lambda s, _: _functions(s, "SELECT gid, cell FROM contributing_cells(array('A', 'B'))"), "SELECT * FROM (VALUES (CAST(0 AS BIGINT), '(A,B)'), (1, '(A,*)'), (2, '(*,B)'), (3, '(*,*)')) AS t(gid, cell)")


def queries() -> dict[str, Query]:
    return dict(_QUERIES)


def oracle_sql() -> dict[str, str]:
    return dict(_SQL)
