"""All methods against Spark's CUBE and DuckDB, with hard cases."""

import random
from collections import Counter

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from icelattice import catalogue
from icelattice.operators import arraycube, bottomup, encode, kernel, naive, prefixtree, query, sparse
from icelattice.operators.factorized import Coded, iceberg_cube
from icelattice.plans import costs, lattice
from icelattice.plans.spec import CubeSpec
from icelattice.plans.sqltext import cube_sql
from icelattice.sources import io
from icelattice.sources.relations import RELATIONS, W1, W4, W5, zipf
from icelattice.sources.work import WorkTables


def rows(df):
    return sorted(map(repr, map(tuple, df.collect())))


METHODS = {"factorized": iceberg_cube, "hash": naive.hash_cube, "union": naive.cuboid_union, "bottomup": bottomup.cube, "array": arraycube.cube, "prefixtree": prefixtree.cube}


@pytest.mark.parametrize("method", METHODS)
@pytest.mark.parametrize("r", [W4, W5], ids=lambda r: r.name)
def test_methods_agree(spark, sf, method, r):
    df, spec = r.load(spark, sf), CubeSpec(r.dims, 4)
    assert rows(METHODS[method](df, spec)) == rows(naive.native_cube(df, spec))


@pytest.mark.parametrize("options", [{"version": "v1.0"}, {"version": "v1.22", "table_limit": 32}, {"table_limit": 6, "local_rows": 40}, {"version": "marginal", "table_limit": 12, "local_rows": 30}, {"compress": False}, {"majors_of_root": [0, 3, 1, 0]}], ids=str)
def test_thresholds_do_not_change_the_cube(spark, sf, options):
    df, spec = W5.load(spark, sf), CubeSpec(W5.dims, 3)
    assert rows(iceberg_cube(df, spec, **options)) == rows(naive.native_cube(df, spec))


def test_against_duckdb(spark, sf):
    r = zipf(4, 6, 1.5)
    for t in ("lineitem",):
        duckdb.sql(f"CREATE OR REPLACE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    expected = sorted(map(repr, duckdb.sql(cube_sql(r.sql, r.dims, 20)).fetchall()))
    assert rows(iceberg_cube(r.load(spark, sf), CubeSpec(r.dims, 20))) == expected


CASES = {
    "empty": [],
    "one": [("a", 1, 1.0)],
    "constant": [("a", 1, 1.0)] * 5,
    "unique": [(str(i), i, float(i)) for i in range(6)],
    "nulls": [(None, None, None), (None, 1, None), ("a", None, 0.0), (None, None, None)],
    "floats": [("a", 1, float("nan")), ("b", 1, float("nan")), ("a", 2, -0.0), ("a", 2, 0.0)],
}


@pytest.mark.parametrize("last_dims", [1, 2])
def test_native_by_steps(spark, sf, last_dims):
    """CUBE by one dimension after the other is CUBE; cells below the threshold have no rows in later steps."""
    for df, spec in ((W5.load(spark, sf), CubeSpec(W5.dims, 3)), (spark.createDataFrame(CASES["nulls"] + CASES["floats"], "`select` string, `n` int, `x y` double"), CubeSpec(("select", "n", "x y"), 1))):
        assert rows(naive.native_cube_by_steps(df, spec, one_cube=0, last_dims=last_dims)) == rows(naive.native_cube(df, spec))
    assert rows(catalogue.queries()["native_w2"](spark, sf)) == rows(naive.native_cube(RELATIONS["w2"].load(spark, sf), CubeSpec(RELATIONS["w2"].dims, 60)))
    plan = catalogue.queries()["native_w2"](spark, sf)._jdf.queryExecution().optimizedPlan().toString()
    assert max(x.count("], [") for x in plan.split("\n") if "Expand" in x) <= 2**naive.LAST_DIMS  # not 2 ** 7 rows for each tuple


@pytest.mark.parametrize("case", CASES)
@pytest.mark.parametrize("min_sup", [1, 2, 100])
def test_hard_cases(spark, case, min_sup):
    df = spark.createDataFrame(CASES[case], "`select` string, `n` int, `x y` double")
    spec = CubeSpec(("select", "n", "x y"), min_sup)
    expected = [] if case == "empty" else rows(naive.native_cube(df, spec))
    for method in (iceberg_cube, bottomup.cube, prefixtree.cube):
        assert rows(method(df, spec)) == expected
    assert rows(bottomup.cube(df, spec, dim_order=("x y", "select", "n"))) == expected


def test_one_dimension(spark):
    df = spark.createDataFrame([(v,) for v in (1, 2, 1, 1, 2, 4, 3, 2, 2)], "v int")
    assert rows(iceberg_cube(df, CubeSpec(("v",), 2))) == rows(naive.native_cube(df, CubeSpec(("v",), 2)))


def test_ranking_by_range_partitions(spark, sf):
    df, spec = W5.load(spark, sf), CubeSpec(W5.dims, 3)
    tables = WorkTables(spark)
    here, spread = Coded(df, spec, tables), Coded(df, spec, tables, small=2)
    assert here.small and not spread.small
    assert here.survivors() == spread.survivors()
    assert here.heads(10) == spread.heads(10)
    assert here.above(20) == spread.above(20)


def test_worked_example(spark):
    df = spark.createDataFrame(list(enumerate((1, 2, 1, 1, 2, 4, 3, 2, 2), 1)), "id long, value int")
    found = encode.shared_array(df, "id", "value", 2).orderBy(F.desc("cnt")).collect()
    assert [(r["cnt"], r["value"], r["offset"], r["tuples"]) for r in found] == [(4, 2, 3, [2, 5, 8, 9]), (3, 1, 0, [1, 3, 4])]


def test_full_cube_sums(spark, sf):
    df = W1.load(spark, sf)
    total = df.count()
    cells = iceberg_cube(df, CubeSpec(W1.dims, 1))
    assert {r["covered"] for r in costs.cells_per_cuboid(cells).collect()} == {total}
    assert costs.diff(cells, naive.native_cube(df, CubeSpec(W1.dims, 1)), W1.dims) == {"missing": 0, "extra": 0, "wrong": 0}


def test_refusals(spark):
    wide = spark.createDataFrame([tuple(range(22))], ", ".join(f"d{i} int" for i in range(22)))
    spec = CubeSpec(tuple(wide.columns), 1)
    for method in (naive.hash_cube, naive.cuboid_union):
        with pytest.raises(ValueError):
            method(wide, spec)
    big = spark.range(2000).select(*[(F.col("id") + i).alias(f"d{i}") for i in range(4)])
    with pytest.raises(ValueError):
        arraycube.cube(big, CubeSpec(tuple(big.columns), 1))


@pytest.mark.parametrize("chunk_cells", [40, 3000, arraycube.CHUNK_CELLS])
def test_large_arrays(spark, sf, monkeypatch, chunk_cells):
    """More cells than are always allowed, but fewer than a chunk for each tuple: chunks as arrays and as lists of places."""
    monkeypatch.setattr(arraycube, "MOST_CELLS", 100)
    for r, m in ((W5, 3), (W4, 1)):
        df, spec = r.load(spark, sf), CubeSpec(r.dims, m)
        assert rows(arraycube.cube(df, spec, chunk_cells)) == rows(naive.native_cube(df, spec))


def test_places_equal_arrays():
    rng = np.random.default_rng(2)
    lens, cards = [3, 5, 2, 4], [9, 5, 2, 7]
    at = np.unravel_index(rng.choice(120, 30, replace=False), lens)
    at, n = [x + 1 for x in at], rng.integers(1, 9, 30)
    array = np.zeros([x + 1 for x in lens], np.int64)
    array[tuple(at)] = n
    arraycube.sum_axes(array, cards)
    some, sums = arraycube.sum_places(at, n, lens, cards)
    assert all((a == b).all() for a, b in zip(some, np.nonzero(array))) and (sums == array[np.nonzero(array)]).all()


def test_partitions(spark):
    for d in (3, 4, 5):
        p = lattice.ordered_partition(d)
        assert lattice.verify_partition(spark, p)
        assert sum(map(lattice.pattern_size, p)) == 3**d
    assert lattice.verify_partition(spark, lattice.cyclic3())
    assert not lattice.verify_partition(spark, lattice.cyclic3()[:4])
    reordered = lattice.reordered_partition(3, (1, 0, 2), (1,))
    assert [lattice.subspace_dims(x) for x in reordered] == [2, 3, 2, 2]


@pytest.mark.parametrize("version", ["v1.22", "skip", "minor_mass", "marginal"])
def test_versions_hold_at_distributed_levels(spark, sf, version):
    df, spec = W5.load(spark, sf), CubeSpec(W5.dims, 3)
    assert rows(iceberg_cube(df, spec, version, table_limit=6, local_rows=40)) == rows(naive.native_cube(df, spec))


def test_many_calls_choose_as_one_call(spark, sf):
    import dataclasses

    from icelattice.plans import majors
    from icelattice.plans.spec import variant

    coded = Coded(W5.load(spark, sf), CubeSpec(W5.dims, 2), WorkTables(spark))
    stats = spark.createDataFrame([(0, d, k + 1, c, k + 1) for d, counts in enumerate(coded.counts) for k, c in enumerate(counts)], "call int, dim int, code int, cnt long, rank int")
    tuples = spark.createDataFrame([(0, coded.tuples)], "call int, tuples long")
    cards = spark.createDataFrame([(0, d, len(c)) for d, c in enumerate(coded.counts)], "call int, dim int, card long")
    other = dataclasses.replace(variant("v1.0"), weight=lambda count, before, tuples, majors_: count * 1.0)
    for v in ("v1.0", "v1.22", "v1.3", "skip", "marginal", other):
        for limit in (8, 60, 500):
            chosen = variant(v).with_limit(limit)
            found = majors.select_all(stats, tuples, chosen, cards).filter("major").groupBy("dim").count().collect()
            expected = majors.select(coded.counts, coded.tuples, chosen, [len(c) for c in coded.counts])
            assert [dict(map(tuple, found)).get(d, 0) for d in range(4)] == expected


def test_sums_are_pruned_as_counts(spark):
    df = spark.createDataFrame([("a", 1, 5), ("a", 2, None), ("b", 1, 0), ("b", None, 7), (None, 1, 3), ("a", 1, 4)], "x string, y int, q long")
    for least in (1, 4, 9, 100):
        found = rows(query.sum_cube(df, CubeSpec(("x", "y"), least), "q"))
        assert found == rows(df.cube("x", "y").agg(F.grouping_id().alias("gid"), F.sum("q").alias("total")).filter(F.col("total") >= least).select("x", "y", "gid", "total"))
    with pytest.raises(ValueError):
        query.sum_cube(df.withColumn("q", F.lit(-1)), CubeSpec(("x", "y"), 1), "q")


def test_carried_ids_and_no_masks(spark, sf):
    df, spec = W5.load(spark, sf), CubeSpec(W5.dims, 3)
    expected = rows(naive.native_cube(df, spec))
    assert rows(iceberg_cube(df, spec, carry="ids", majors_of_root=[1, 4, 2, 3])) == expected
    assert rows(iceberg_cube(df, spec, masking=False, majors_of_root=[1, 4, 2, 3])) == expected


def test_explain_and_gauges(spark, sf):
    from icelattice.operators.factorized import explain

    with costs.Gauges(spark) as gauges:
        told = explain(W5.load(spark, sf), CubeSpec(W5.dims, 3))
    assert told["path"] == "tasks" and told["tuples"] == 1000 and "Physical Plan" in told["plan"]
    assert told["work_counted"] <= 1000 * 16 and told["next_level_tuples"] >= 0
    assert gauges.found["jobs"] > 0 and gauges.found["stages"] >= gauges.found["jobs"] - 1 and gauges.found["input_records"] > 0


def test_axes_are_summed_from_the_smallest_parent():
    import numpy as np

    cards = [4, 2, 3]
    array = np.zeros([c + 1 for c in cards], np.int64)
    array[1:, 1:, 1:] = np.arange(24).reshape(4, 2, 3)
    whole = array[1:, 1:, 1:].copy()
    arraycube.sum_axes(array, cards)
    for at in np.ndindex(*array.shape):
        part = whole[tuple(slice(None) if x == 0 else slice(x - 1, x) for x in at)]
        assert array[at] == part.sum()
    order = arraycube.plan_order(cards)
    for kept, parent in arraycube.parent_tree(cards).items():
        gone = [d for d in order if not kept >> d & 1]
        assert parent == kept | 1 << gone[0]
    assert arraycube.memory_cells(cards, [1, 1, 1], order) == 1 + 2 + 6


def test_bottom_up_against_brute_force():
    import random
    from collections import Counter
    from itertools import combinations

    import numpy as np

    rng = random.Random(3)
    for _ in range(20):
        n, t, m = rng.randint(1, 4), rng.randint(1, 60), rng.randint(1, 5)
        base = [[rng.randint(0, 4) for _d in range(n)] for _t in range(t)]
        cells, counts = bottomup.partitions(np.zeros(t, np.int64), np.array(base), np.ones(t, np.int64), np.zeros((1, n), np.int64), m)
        found = Counter()
        for row in base:
            for k in range(n + 1):
                for c in combinations(range(n), k):
                    if all(row[d] for d in c):
                        found[tuple(row[d] if d in c else 0 for d in range(n))] += 1
        assert dict(zip(map(tuple, cells.tolist()), counts.tolist())) == {k: v for k, v in found.items() if v >= m}


def test_prefix_plan_visits_each_cuboid_once():
    for d in range(1, 7):
        masks = [m for m, _ in prefixtree.plan(d)]
        assert sorted(masks) == list(range(1 << d))


def test_closed_and_gradient_cells(spark, sf):
    df, spec = W4.load(spark, sf), CubeSpec(W4.dims, 3)
    cells = iceberg_cube(df, spec)
    closed = query.closed_cells(cells, W4.dims)
    assert 0 < closed.count() < cells.count()
    assert query.gradient_pairs(cells, W4.dims, 0.5).filter("child_cnt < 0.5 * cnt").isEmpty()


def test_sinks_and_sources(spark, sf, tmp_path):
    cells = naive.native_cube(W4.load(spark, sf), CubeSpec(W4.dims, 5))
    io.write_cube(cells, f"file://{tmp_path}/cube")
    assert rows(io.read_cube(spark, f"file://{tmp_path}/cube").select(cells.columns)) == rows(cells)
    with pytest.raises(ValueError):
        io.read(spark, "x", "csv")
    io.register(spark)
    made = spark.read.format("zipf").option("d", 3).option("c", 5).option("t", 1000).option("s", 1).load()
    assert made.count() == 1000 and made.columns == ["d1", "d2", "d3"]
    top = made.groupBy("d1").count().orderBy(F.desc("count")).first()
    assert top["d1"] == 0


def test_no_cartesian_product_and_pruned_scan(spark, sf):
    plan = iceberg_cube(W1.load(spark, sf), CubeSpec(W1.dims, 5))._jdf.queryExecution().toString()
    assert "CartesianProduct" not in plan and "BroadcastNestedLoopJoin" not in plan
    scan = W1.load(spark, sf)._jdf.queryExecution().toString()
    assert "l_extendedprice" not in scan.split("== Physical Plan ==")[1]


def test_experiments_at_printed_sizes(spark, sf, tmp_path):
    from collections import Counter
    from itertools import combinations

    from icelattice import catalogue

    spark.read.parquet(f"{sf}/lineitem.parquet").orderBy("l_orderkey", "l_linenumber").limit(1000).coalesce(1).write.parquet(f"{tmp_path}/lineitem.parquet")
    base = [tuple(r) for r in zipf(9, catalogue.MIXED, 1).load(spark, str(tmp_path)).collect()]
    counts = Counter((c, tuple(t[i] for i in c)) for t in base for k in range(10) for c in combinations(range(9), k))
    found = catalogue.queries()["exp_versions_work"](spark, str(tmp_path)).collect()
    assert len(found) == 5 and {r["cells"] for r in found} == {sum(n >= 60 for n in counts.values())}


def test_versions_run_one_after_the_other(spark, sf):
    """The work of each version is stored when the next one starts: no plan holds the exchanges of all."""
    plan = catalogue.queries()["exp_versions_work"](spark, sf)._jdf.queryExecution().optimizedPlan().toString()
    assert "MapInArrow" not in plan and plan.count("parquet") == len(catalogue.VERSIONS)


def test_late_events_and_updates(spark, tmp_path):
    """Events that come after the watermark are dropped from windows, and counts of a stateful operator grow from batch to batch."""
    from icelattice.streaming import cubes as streams

    schema = "ts timestamp, kind string"
    days = [["2024-01-01 10:00:00", "2024-01-01 11:00:00"], ["2024-01-05 10:00:00"], ["2024-01-05 11:00:00"], ["2024-01-01 12:00:00"], ["2024-01-09 10:00:00"]]
    for k, batch in enumerate(days):
        spark.createDataFrame([(t, "a") for t in batch], "ts string, kind string").select(F.col("ts").cast("timestamp").alias("ts"), "kind").coalesce(1).write.parquet(f"{tmp_path}/in/part={k}")
    import glob
    import os
    import shutil

    (tmp_path / "flat").mkdir()
    for k in range(len(days)):
        shutil.copy(glob.glob(f"{tmp_path}/in/part={k}/*.parquet")[0], f"{tmp_path}/flat/{k}.parquet")
        os.utime(f"{tmp_path}/flat/{k}.parquet", (1_700_000_000 + 60 * k,) * 2)  # files are read oldest first

    def replay(make, mode, name):
        source = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(f"file://{tmp_path}/flat")
        out = make(source)
        out.writeStream.outputMode(mode).foreachBatch(lambda b, n: b.write.mode("overwrite").parquet(f"file://{tmp_path}/{name}/batch={n}")).option("checkpointLocation", f"file://{tmp_path}/{name}-check").trigger(availableNow=True).start().awaitTermination()
        return spark.read.schema(out.schema).parquet(f"file://{tmp_path}/{name}/*")

    cells = replay(lambda e: streams.windowed_cube(e, ["kind"], "1 day", late="1 day"), "append", "cube").filter("gid = 0")
    assert {(str(r["window_start"])[:10], r["cnt"]) for r in cells.collect()} == {("2024-01-01", 2), ("2024-01-05", 2)}
    counts = replay(lambda e: streams.running_counts(e, "kind"), "update", "counts")
    assert sorted(r["cnt"] for r in counts.collect()) == [2, 3, 4, 5, 6]


def test_gradients_by_plain_loops(spark):
    df = spark.createDataFrame([("a", 1), ("a", 1), ("a", None), ("b", 1), (None, 1)], "x string, y int")
    cells = {(r["x"], r["y"], r["gid"]): r["cnt"] for r in naive.native_cube(df, CubeSpec(("x", "y"), 1)).collect()}
    expected = set()
    for (x, y, gid), cnt in cells.items():
        for bit, along in ((2, "x"), (1, "y")):
            if not gid & bit:
                parent = (None if bit == 2 else x, None if bit == 1 else y, gid | bit)
                if cnt >= 0.6 * cells[parent]:
                    expected.add((*parent, cells[parent], along, cnt))
    found = query.gradient_pairs(naive.native_cube(df, CubeSpec(("x", "y"), 1)), ("x", "y"), 0.6)
    assert set(map(tuple, found.collect())) == expected


LATTICE = ["lattice_nodes_3", "ordered_partition_3", "ordered_partition_4", "ordered_partition_5", "cyclic_partition_3", "reordered_partition_3", "lattice_tree_bottom_up", "lattice_tree_top_down", "lattice_tree_integrated", "contributing_cells", "prefix_tree_plan_5", "memory_model"]


@pytest.fixture(scope="module")
def few_lines(spark, tmp_path_factory):
    """A lineitem table of few rows, unlike the given one."""
    sf = str(tmp_path_factory.mktemp("few"))
    rows_ = [("A" if i % 3 else None, "F" if i % 5 else "O", i % 4, i % 7 / 100, 0.01 * (i % 2)) for i in range(90)]
    spark.createDataFrame(rows_, ", ".join(f"{d} {k}" for d, k in zip(W1.dims, ("string", "string", "int", "double", "double")))).coalesce(1).write.parquet(f"{sf}/lineitem.parquet")
    return sf


@pytest.mark.parametrize("name", LATTICE)
def test_lattice_queries_read_their_table(spark, few_lines, sf, name):
    run, sql = catalogue.queries()[name], catalogue.oracle_sql()[name]
    con = duckdb.connect()
    con.execute(f"CREATE VIEW lineitem AS SELECT * FROM '{few_lines}/lineitem.parquet/*.parquet'")
    found = rows(run(spark, few_lines))
    assert found == sorted(map(repr, con.execute(sql).fetchall()))
    assert found != rows(run(spark, sf))


def test_packed_calls_are_the_calls_of_the_root(spark):
    """Expanded and merged in tasks, in one word or several, with and without masks: the same tuples of the same calls."""
    from icelattice.operators import kernel, sparse

    rng = np.random.default_rng(7)
    rows = spark.createDataFrame([(*map(int, r), 1) for r in rng.integers(0, 5, (500, 4))], "c0 int, c1 int, c2 int, c3 int, w long").repartition(3)
    mc, order = [1, 0, 4, 2], [1, 0, 2, 3]
    for largest in ([4] * 4, [1 << 40] * 4):
        layout = kernel.Layout.of(largest)
        for masking in (True, False):
            one = [F.when(F.col("dim") == i, F.col("code")).otherwise(F.lit(0)) for i in range(4)]
            plain = sparse.pack(sparse.expand_root(rows, mc, order, masking), one, layout)
            names = sparse.names(layout)
            count = lambda df: {tuple(r)[:-1]: r["n"] for r in df.groupBy(*names).agg(F.sum("w").alias("n")).collect()}
            assert count(sparse.expand_packed(rows, mc, order, layout, masking)) == count(plain)
            larger = sparse.expand_packed(rows, mc, order, layout, masking, [2, 3, 0, 0])
            held = plain.filter(~F.col(f"f{layout.word[0]}").isin([2 << layout.shift[0]]) if layout.words == 1 else ~(F.col("f0") == 2))
            kept = {k: n for k, n in count(held).items() if not 1 <= (k[layout.word[1]] >> layout.shift[1]) & ((1 << layout.bits[1]) - 1) <= 3}
            assert count(larger) == kept


def test_slots_are_the_digits_of_md5(spark, sf):
    from icelattice.sources import relations

    line = relations.table(spark, sf, "lineitem")
    old = F.conv(F.substring(F.md5(F.concat(F.expr("concat_ws('-', l_orderkey, l_linenumber, l_partkey, l_suppkey)"), F.lit(":3"))), 1, 8), 16, 10).cast("long") % 4096
    assert line.filter(relations._slot(3) != old).count() == 0 and line.agg(F.count_distinct(relations._slot(3))).first()[0] > 3000


def test_parcels_hold_the_rows_of_calls(spark):
    """One of Spark's rows for all rows that a task has for a bucket; opened they are those that go one by one."""
    rng = random.Random(5)
    data = [(*[rng.randint(0, m) for m in (3, 9, 700, 2)], 1 + (i % 5 == 0)) for i in range(3000)]
    rows = spark.createDataFrame(data, "c0 int, c1 int, c2 int, c3 int, w long").repartition(3)
    counts = [[sum(r[d] == k for r in data) for k in range(1, m + 1)] for d, m in enumerate((3, 9, 700, 2))]
    mc, order, larger = [1, 0, 3, 2], [1, 0, 2, 3], [2, 0, 5, 2]
    for layout in (kernel.Layout.of([3, 9, 700, 2]), kernel.Layout((0, 1, 2, 2), (0, 0, 0, 20), (5, 30, 12, 5))):
        names = [*sparse.names(layout), "w"]
        want = Counter()
        for r in sparse.expand_packed(rows, mc, order, layout, True, larger).collect():
            want[tuple(r[c] for c in names[:-1])] += r["w"]
        for known in (counts, None):
            sent = sparse.expand_packed(rows, mc, order, layout, True, larger, 7, known).collect()
            assert len(sent) <= 3 * 4 * 7
            got, where = Counter(), {}
            for r in sent:
                call, words, w, fixed = sparse.opened([r["rows"]], layout)
                assert 0 <= r["bucket"] < 7
                w = np.ones(len(call), int) if w is None else w
                for i in range(len(call)):
                    f = tuple(int(x[call[i]]) for x in fixed)
                    assert where.setdefault(f, r["bucket"]) == r["bucket"]
                    got[(*f, *[int(x[i]) for x in words])] += int(w[i])
            assert got == want


def test_known_whole_numbers_need_no_join(spark):
    data = [(i % 4 if i % 9 else None, 5 - i % 3, 2**62 if i == 7 else -(i % 2)) for i in range(300)]
    df = spark.createDataFrame(data, "a int, b long, c long")
    spec = CubeSpec(("a", "b", "c"), 20)
    cells = iceberg_cube(df, spec)
    assert "Join" not in cells._jdf.queryExecution().optimizedPlan().toString()
    assert Counter(map(tuple, cells.collect())) == Counter(map(tuple, naive.native_cube(df, spec).collect()))


def test_hashed_relations_are_those_of_columns(spark, sf):
    from icelattice.sources import relations

    for d, c, s in ((10, 10, 1.5), (2, [300, 1], 0)):
        cards = [c] * d if isinstance(c, int) else c
        plain = relations._controlled("plain", d, lambda j: relations._slot(j + 1), lambda j: relations._slot_sql(j + 1), cards, s).load(spark, sf)
        assert Counter(map(tuple, relations.zipf(d, c, s).load(spark, sf).collect())) == Counter(map(tuple, plain.collect()))


@pytest.mark.parametrize("masking", [True, False])
def test_large_calls_are_cubes_of_their_own(spark, monkeypatch, masking):
    """Calls too large for a task, and those inside them, without the way level by level."""
    from icelattice.operators import factorized

    rng = random.Random(8)
    data = [tuple(min(int(rng.expovariate(0.6)), 9) if rng.random() < 0.95 else None for _ in range(4)) for _ in range(1500)]
    df, spec = spark.createDataFrame(data, "a int, b long, c int, d int"), CubeSpec(("a", "b", "c", "d"), 5)
    split = []
    make = factorized._split
    monkeypatch.setattr(factorized, "_split", lambda *a: split.append(len(a[1])) or make(*a))
    monkeypatch.setattr(factorized, "_level", None)
    monkeypatch.setattr(factorized, "MOST_SPLIT", 10**6)
    for version in ("v1.3", "v1.22"):
        split.clear()
        cells = iceberg_cube(df, spec, version, table_limit=20, local_rows=100, masking=masking)
        assert Counter(map(tuple, cells.collect())) == Counter(map(tuple, naive.native_cube(df, spec).collect()))
        assert len(split) > 1, "a call inside a call"
