"""Queries that must pair by rare elements, or read a given table, beside their SQL or a plain count."""

import itertools
import random

import duckdb
import numpy as np
import pyarrow as pa
import pytest

import __spark_entry__ as entry
from neardup.functions.permute import LinearPermutations
from neardup.operators import bits, cluster, meet, prefix, resemblance, sketch
from neardup.operators.prefix import candidates
from neardup.operators.sets import PORTABLE, shingle_arrays, shingle_set

D = "/root/testdata/sf0.001"
TABLE_READERS = ["acceptance_curve_linear", "acceptance_curve_log", "acceptance_table", "acceptance_with_collisions", "collision_table", "count_rule", "error_bounds", "filter_search", "fingerprint_length_rule", "group_probability", "half_point_grid"]


def sets_of(seed=4):
    """Sets that all hold three common elements, some near ones, copies, one of a single element."""
    rng = random.Random(seed)
    sets = [{1, 2, 3} | {rng.randrange(10, 10**9) for _ in range(rng.randrange(5, 30))} for _ in range(60)]
    for s in list(sets[:25]):
        t = sorted(s)
        rng.shuffle(t)
        sets.append(set(t[: rng.randrange(3, len(t) + 1)]) | {rng.randrange(10**9) for _ in range(rng.randrange(4))})
    return [*sets, *sets[:6], {1}, {1}]


@pytest.mark.parametrize("rho", [0.3, 0.5, 0.8])
def test_near_pairs_meet_at_rare_elements(spark, rho):
    sets = sets_of()
    df = spark.createDataFrame([(i, x) for i, s in enumerate(sets) for x in s], "doc_id long, fp long")
    want = {(a, b): len(x & y) / len(x | y) for (a, x), (b, y) in itertools.combinations(enumerate(sets), 2) if len(x & y) / len(x | y) > rho}
    got = {(r["a"], r["b"]): r["resemblance"] for r in resemblance.exact_near_duplicates(df, rho).collect()}
    assert got == pytest.approx(want) and len(want) >= 10
    packed = spark.createDataFrame([(i, list(s)) for i, s in enumerate(sets)], "id long, s array<long>")
    met = candidates(packed, lambda n: (rho * n).clip(1), rho).count()
    assert len(want) <= met < len(sets) * (len(sets) - 1) // 2 // 4  # an inverted list pairs all of them


def test_sketch_star_links(spark):
    rng = random.Random(9)
    rows = [[rng.randrange(10**6) if i > 2 else i for i in range(20)] for _ in range(50)]
    for r in list(rows[:30]):
        rows.append([v if rng.random() < 0.6 else rng.randrange(10**6) for v in r])
    rows += rows[:10]
    df = spark.createDataFrame(list(enumerate(rows)), "doc_id long, sketch array<long>")
    want = cluster.components(cluster.links(cluster.shared_pairs(cluster.inverted(df)), 20, 0.5), df)
    assert sorted(cluster.cluster_sketches(df, 20, 0.5).collect()) == sorted(want.collect())


@pytest.mark.parametrize("name", TABLE_READERS)
def test_reads_a_given_table(spark, name):
    con = duckdb.connect()
    for t in ("orders", "lineitem"):
        con.execute(f"create view {t} as select * from '{D}/{t}.parquet'")
    df = entry.queries()[name](spark, D)
    read = spark.read.parquet(f"{D}/orders.parquet").inputFiles() + spark.read.parquet(f"{D}/lineitem.parquet").inputFiles()
    plain = lambda rows: sorted((tuple(round(v, 5) if isinstance(v, float) else v for v in r) for r in rows), key=repr)
    assert plain(map(tuple, df.collect())) == plain(con.execute(entry.oracle_sql()[name]).fetchall())
    assert name in ("acceptance_table", "filter_search") or set(df.inputFiles()) & set(read)  # those two read a table of their own first


@pytest.mark.parametrize("universe, most", [(40, 4096), (300, 4096), (300, 100)])
def test_near_set_counts(spark, monkeypatch, universe, most):
    rng = random.Random(universe)
    sets = [set(rng.sample(range(-5, universe), rng.randrange(1, 35))) for _ in range(40)]
    sets += [set(range(-5, universe)), set(range(-5, universe - 1)), set(), set(), *[set(s) for s in sets[:9]], *[set(list(s)[1:]) for s in sets[:20]]]
    df = spark.createDataFrame([(i, x) for i, s in enumerate(sets) for x in s or [None]], "set_id long, fp long")
    monkeypatch.setattr(bits, "MOST_ELEMENTS", most)
    monkeypatch.setattr(bits, "CLASSES", 16)
    for rho in (0.3, 0.5):
        near = lambda x, y: bool(x & y) and len(x & y) / len(x | y) > rho
        want = [(i, min(j for j, y in enumerate(sets) if y == x) if x else i, sum(i != j and near(x, y) for j, y in enumerate(sets))) for i, x in enumerate(sets)]
        assert sorted(map(tuple, bits.near_set_counts(df, rho, "set_id").collect())) == want


@pytest.mark.parametrize("name", ["user_resemblance", "embedding_sign_resemblance"])
def test_set_counts_equal_their_sql(spark, tmp_path, name):
    con = duckdb.connect()
    con.execute(f"create table events as select * from '{D}/events.parquet'")
    con.execute(f"create table embeddings as select * from '{D}/embeddings.parquet'")
    con.execute("insert into events select event_id + 1000000, ts, user_id + 1000000, event_type, value, case when user_id % 7 = 0 then null else props end from events")
    con.execute("insert into embeddings select vec_id + 1000000, embedding, label from embeddings union all select 2000000, null, 0 union all select 2000001, [], 0 union all select 2000002, [-1.0::float], 0")
    for t in ("events", "embeddings"):
        con.execute(f"copy {t} to '{tmp_path}/{t}.parquet'")
    got = sorted(map(tuple, entry.queries()[name](spark, str(tmp_path)).collect()))
    assert got == sorted(con.execute(entry.oracle_sql()[name]).fetchall()) and any(c != i for i, c, _ in got)


def test_shared_pairs_in_tiles(spark, monkeypatch):
    rng = random.Random(11)
    rows = [[rng.randrange(40) + 2**30 for _ in range(20)] for _ in range(60)]
    rows += [[v if rng.random() < 0.7 else rng.randrange(2**31 - 1) for v in r] for r in rows[:20]] + rows[5:15] + rows[5:8]
    df = spark.createDataFrame(list(enumerate(rows)), "doc_id long, sketch array<long>")
    shared = {(a, b): sum(u == v for u, v in zip(x, y)) for (a, x), (b, y) in itertools.combinations(enumerate(rows), 2)}
    first = [rows.index(r) for r in rows]
    monkeypatch.setattr(cluster, "BLOCK", 8)
    monkeypatch.setattr(cluster, "DENSE", 40)
    for bound in (2**31 - 1, 2**61):
        want = {(a, b, n) for (a, b), n in shared.items() if n >= 4 and first[a] == a and first[b] in (a, b)}
        assert sorted(map(tuple, cluster.shared_class_pairs(df, 4, bound, 20).collect())) == sorted(want) and len(want) > 30
        assert tuple(cluster.shared_totals(df, bound, 20).first()) == (sum(shared.values()), sum(n > 0 for n in shared.values()))


def arrays_of(spark, sets):
    return spark.createDataFrame([(i, sorted(s)) for i, s in enumerate(sets)], "doc_id long, fp array<long>")


def test_shingle_arrays(spark):
    docs = spark.createDataFrame([(i, " ".join(f"w{(i * j) % 7}" for j in range(i))) for i in range(40)] + [(99, None)], "doc_id long, text string")
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", 7)  # a document's rows stand in several batches
    try:
        got = {r["doc_id"]: r["fp"] for r in shingle_arrays(docs, PORTABLE).collect()}
    finally:
        spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")
    want = {}
    for r in shingle_set(docs, PORTABLE).collect():
        want.setdefault(r["doc_id"], []).append(r["fp"])
    assert got == {i: sorted(s) for i, s in want.items()} and len(got) == 39


@pytest.mark.parametrize("rho", [0.3, 0.8])
def test_near_pairs_of_arrays_in_small_parts(spark, monkeypatch, rho):
    for module, name, value in ((prefix, "PART", 64), (prefix, "STEP", 16), (meet, "BLOCK", 5), (meet, "GROUP", 3)):
        monkeypatch.setattr(module, name, value)
    sets = sets_of(8)
    want = {(a, b): len(x & y) / len(x | y) for (a, x), (b, y) in itertools.combinations(enumerate(sets), 2) if len(x & y) / len(x | y) > rho}
    rows = resemblance.exact_near_duplicates(arrays_of(spark, sets), rho).collect()
    assert {(r["a"], r["b"]): r["resemblance"] for r in rows} == pytest.approx(want) and len(rows) == len(want) >= 10


def test_candidates_are_sent_packed(spark):
    """Elements and ids of a part stand in one row, and rows of sets that aren't in a pair stay where they are."""
    sets = [set(range(i * 100, i * 100 + 60)) for i in range(200)] + [set(range(3, 62)), set(range(8, 60))]
    rows = arrays_of(spark, sets)
    near = resemblance.exact_near_duplicates(rows, 0.5)
    assert sorted((r["a"], r["b"]) for r in near.collect()) == [(0, 200), (0, 201), (200, 201)]
    met = candidates(rows, lambda n: np.ceil(0.5 * n), 0.5)
    plan = met._jdf.queryExecution().executedPlan().toString()
    assert "SortMergeJoin" not in plan and plan.count("MapInArrow") == 3
    read = []
    sent = lambda a, b, offsets, flat: (read.append(0), [np.full(len(a), len(offsets) - 1)])[1]
    found = meet.meet(near.select("a", "b"), rows, sent, ["rows"]).collect()
    assert len(found) == 3 and all(r["rows"] == 3 for r in found)


def test_slices_keep_all_rows(monkeypatch):
    sizes = [3, 0, 7, 1, 40, 2, 2, 2, 0, 9]
    batch = pa.RecordBatch.from_arrays([pa.array(range(10)), pa.array([list(range(n)) for n in sizes], pa.list_(pa.int64()))], names=["id", "s"])
    monkeypatch.setattr(prefix, "SLICE", 8)
    parts = list(prefix.slices([batch, batch.slice(2, 5)]))
    assert [r["id"] for p in parts for r in p.to_pylist()] == [*range(10), *range(2, 7)]
    assert all(len(p) == 1 or sum(len(r["s"]) for r in p.to_pylist()) <= 8 for p in parts) and len(parts) > 6


def test_signatures_bound_what_is_common():
    rng = np.random.default_rng(5)
    sets = [np.unique(rng.integers(-(2**60), 2**60, n)) for n in (1, 2, 5, 17, 60, 200, 900, 1100, 5000)]
    sets += [np.unique(np.concatenate([s[: len(s) // 2 + 1], rng.integers(0, 2**60, 30)])) for s in sets]
    batch = pa.RecordBatch.from_arrays([pa.array(range(len(sets))), pa.array([s.tolist() for s in sets], pa.list_(pa.int64()))], names=["id", "fp"])
    v = next(meet._signed([batch])).column(1)
    a, b = map(np.array, zip(*itertools.combinations(range(len(sets)), 2)))
    na, nb, most = meet.most_common(a, b, v.offsets.to_numpy(), v.values.to_numpy())
    true = np.array([len(np.intersect1d(sets[i], sets[j])) for i, j in zip(a, b)])
    assert (most >= true).all() and (na == [len(sets[i]) for i in a]).all() and (nb == [len(sets[j]) for j in b]).all()
    apart = (true == 0) & (np.minimum(na, nb) >= 0.3 * np.maximum(na, nb)) & (np.minimum(na, nb) > 30)
    assert apart.sum() >= 10 and np.mean(most[apart] * 1.3 < 0.3 * (na + nb)[apart]) > 0.9  # few are sent whole at a bound of 0.3


def test_estimates_of_pairs_that_meet(spark):
    sets = sets_of(3)
    pairs = spark.createDataFrame([(a, b, a / 7) for a, b in itertools.combinations(range(0, len(sets), 3), 2)], "a long, b long, note double")
    family, rows = LinearPermutations(20), arrays_of(spark, sets)
    flat = rows.selectExpr("doc_id", "explode(fp) as fp")
    text = lambda df: df.selectExpr("cast(doc_id as string) as doc_id", "sketch")
    other = pairs.selectExpr("cast(a as string) as a", "cast(b as string) as b", "note")  # ids of strings are joined, as all were
    plain = lambda df: sorted((int(r["a"]), int(r["b"]), r["note"], r["estimate"]) for r in df.collect())
    of, low = sketch.sketch(flat, family), sketch.bottom_sketch(flat, 8, family)
    assert plain(sketch.estimate(pairs, sketch.sketch(rows, family))) == plain(sketch.estimate(other, text(of)))
    assert sorted(map(tuple, sketch.bottom_sketch(rows, 8, family).collect())) == sorted(map(tuple, low.collect()))
    assert plain(sketch.estimate_bottom(pairs, sketch.bottom_sketch(rows, 8, family), 8)) == plain(sketch.estimate_bottom(other, text(low), 8))
