"""Queries that have to do the whole job where a query with SQL stops early."""

import pytest

from twigmine.functions import inclusion as I
from twigmine.guides import G11, G98
from twigmine.operators import cache as C
from twigmine.operators import mining as X
from twigmine.plans import queries as P
from twigmine.sources import logs as L
from twigmine.sources import workload as Q

from oracle import connect, rows_of


@pytest.mark.parametrize("name", ["session", "url", "page", "session_wild"])
def test_paths_are_mined_to_full_depth(spark, small, name):
    log, guide = L.path_log(spark, small, name)
    assert rows_of(P.QUERIES[f"mine_{name}"](spark, small)) == rows_of(P.frequent_out(X.mine_exhaustive(log, guide, P.SIGMA).frequent))


def test_drawn_logs_are_mined_to_full_depth(spark, small):
    log = P._drawn(spark, small, G98)
    want = rows_of(P.frequent_out(X.mine_exhaustive(log, G98, "0.02").frequent))
    assert rows_of(P.QUERIES["w10_wild"](spark, small)) == want
    assert rows_of(P.frequent_out(X.mine_by_class(log, G98, "0.02", class_rows=5).frequent)) == want
    both = X.mine_by_class(log, G98, "0.02", tests="every")
    assert rows_of(P.frequent_out(both.frequent)) == want and both.levels[0][4] > 20 * X.mine_by_class(log, G98, "0.02").levels[0][4]


@pytest.mark.parametrize("most", [1, 2, 3])
def test_classes_stop_at_a_size(spark, small, most):
    log = L.order_log(spark, small)
    assert rows_of(P.frequent_out(X.mine_by_class(log, G11, "0.1", most).frequent)) == rows_of(P.frequent_out(X.mine_exhaustive(log, G11, "0.1", most).frequent))


def test_the_saving_grows_with_the_guide(spark, small):
    ratio = {r.log: r.ratio for r in P.QUERIES["w3_guide_size"](spark, small).collect()}
    assert 1 < ratio["g11_orders"] < ratio["g67_zipf"] < ratio["g98_zipf"]


def test_lists_cannot_do_without_pruning(spark, small):
    with pytest.raises(ValueError):
        X.mine_chain_test(L.order_log(spark, small), G11, "0.1", prune="none")


def test_overcount_and_verify_are_mined_to_full_depth(spark, small):
    assert P.QUERIES["overcount"](spark, small).agg({"k": "max"}).first()[0] > 4
    assert P.QUERIES["verify"](spark, small).agg({"k": "max"}).first()[0] > 4


def lru(keys, capacity):
    held, hits = [], []
    for k in keys:
        hits.append(k in held)
        held = [*[x for x in held if x != k], k][-capacity:]
    return hits


@pytest.mark.parametrize("capacity,block", [(1, 7), (20, 16), (20, 100_000)])
def test_reuse_distances_across_blocks(spark, capacity, block):
    rows = [(i, i + 1, [1, 2 + i * i % 37 % (5 + i // 40)], None if i % 11 == 0 else str(i % 3)) for i in range(700)]
    queries = spark.createDataFrame(rows, "qid bigint, seq bigint, nodes array<int>, pred string")
    got = [r.hit for r in C.lru_hits_by_distance(queries, capacity, block).orderBy("seq").collect()]
    assert got == lru([(tuple(n), p) for _, _, n, p in rows], capacity)


def test_reuse_distances_of_the_whole_stream(spark, small):
    stream = Q.cache_queries(spark, small).orderBy("seq").collect()
    got = P.QUERIES["lru_distance"](spark, small).orderBy("seq").collect()
    assert [r.qid for r in got] == [r.qid for r in stream]
    assert [r.hit for r in got] == lru([(tuple(r.nodes), r.pred) for r in stream], 20)


def test_reuse_distances_of_ten_thousand(spark):
    q = Q.cache_queries(spark, "/root/testdata/sf0.01")
    assert P.QUERIES["lru_distance"](spark, "/root/testdata/sf0.01").count() == q.count() > 2000


def test_each_pattern_meets_the_whole_pool(spark, monkeypatch):
    pool = L.draw_pool(spark, G98).select("g", "nodes").cache()
    got = I.includes_each(pool.filter("g IN (40, 4990)"), pool, G98).collect()
    trees = {r.g: list(r.nodes) for r in pool.collect()}
    printed, witness = I.Tester(G98, "printed"), I.Tester(G98, "witness")
    assert len(got) == 2 * len(trees) == 10_000
    assert all(r.printed == printed(trees[r.p], trees[r.q]) and r.witness == witness(trees[r.p], trees[r.q]) for r in got)
    asked = []
    monkeypatch.setattr(I, "includes_each", lambda subs, pool, guide: asked.append((subs.count(), pool.count())))
    P.QUERIES["incl_bushy"](spark, "")
    assert asked == [(5000, 5000)]


def test_the_store_loses_no_characters(spark, small):
    want = connect(small).sql("SELECT sum(octet_length(encode(text))) FROM orders JOIN documents ON doc_id = o_orderkey % (SELECT count(*) FROM documents)").fetchall()[0][0]
    got = {r.tag: r.bytes for r in P.QUERIES["w9_store"](spark, small).collect()}
    assert got["review"] == want and P.store_bytes(spark, small) == sum(got.values())


def test_a_histogram_of_lengths_is_that_of_the_texts(spark, small):
    from twigmine.sources import xmlstore as S

    want = S.histogram(S.shred_records(S.records(spark, small)))
    got = S.record_histogram(spark, small)
    assert rows_of(got) == rows_of(want)


@pytest.mark.parametrize("name", ["query_cost", "flagged", "sim_none"])
def test_costs_move_no_texts(spark, small, monkeypatch, name):
    monkeypatch.setattr(P.S, "shred_records", lambda rows: pytest.fail("the store's texts are joined"))
    assert P.QUERIES[name](spark, small).count() > 0


def test_lines_are_dealt_unsorted_and_without_quantity(spark, small):
    from twigmine.sources import xmlstore as S

    plan = S.record_histogram(spark, small)._jdf.queryExecution().executedPlan().toString()
    assert "REPARTITION_BY_COL" in plan and "l_quantity" not in plan


def test_a_filter_on_a_query_does_not_multiply_its_hashes(spark, small):
    queries = Q.cache_queries(spark, small)
    plan = queries.join(queries.limit(5).select("nodes", "pred"), ["nodes", "pred"]).select("nodes")._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("md5(") < 30
    moved = queries._jdf.queryExecution().executedPlan().toString()
    assert "md5(" not in moved[moved.index("Window ["):]


def test_twig_answer_joins_only_what_may_match(spark, small):
    assert not P.QUERIES["twig_answer"](spark, small).inputFiles()


@pytest.mark.parametrize("preds", [None, {"b": "x"}, {"b": "x", "c": "y"}])
def test_matched_trees_in_documents_of_several_matches(spark, preds):
    from twigmine.guides import Guide
    from twigmine.sources import xmlstore as S

    rows = []
    for doc in range(12):
        rows.append((doc, 1, 7, 1, "a", 0, ""))
        for i, (tag, text) in enumerate([("b", "xz"[doc % 2]), ("c", "yw"[doc % 3 > 0]), ("d", ""), ("b", "x"), ("c", "y" if doc > 3 else "")], 2):
            rows.append((doc, i, i, 2, tag, 1, text))
    preds_ = preds or {}
    good = lambda r: preds_.get(r[4], r[6]) == r[6]
    docs = {d for d in range(12) if all(any(r[0] == d and r[4] == t and good(r) for r in rows) for t in "bc")}
    got = S.answer(spark.createDataFrame(rows, S.ELEMENTS), Guide((0, 1, 1), ("a", "b", "c")), [1, 2, 3], preds)
    assert sorted((r.doc, r.pre) for r in got.collect()) == sorted(r[:2] for r in rows if r[0] in docs and r[4] in "abc" and good(r))


@pytest.mark.parametrize("query,policy", [("st_stateful_cache", "lru"), ("st_stateful_pattern_cache", "pattern_lru")])
@pytest.mark.parametrize("files", [1, 9])
def test_a_users_events_in_any_order_of_arrival(spark, tmp_path, query, policy, files):
    from twigmine.streaming import streams as T

    types = ("view", "click", "error", "purchase", "signup")
    at = lambda i: f"timestamp_micros({i})"
    rows = spark.range(900).selectExpr("id AS event_id", f"{at('1700000000000000 + (id * 7919 % 450) * 1000000')} AS ts", "id % 2 AS user_id", f"element_at(array{types}, CAST(1 + id * id % 11 % 5 AS INT)) AS event_type")
    for i in range(files):
        rows.filter(f"event_id % {files} = {i}").coalesce(1).write.mode("append").parquet(str(tmp_path / "events.parquet"))
    size = "spark.sql.execution.arrow.maxRecordsPerBatch"
    spark.conf.set(size, 50)
    try:
        assert rows_of(T.QUERIES[query](spark, str(tmp_path))) == rows_of(T.cache_by_user(rows, policy=policy))
    finally:
        spark.conf.unset(size)


@pytest.mark.parametrize("name", ["align", "cand_kinds", "chain_cands", "class_union", "covers", "covers_witness", "decode", "enc_diff", "encode", "expand_slashes", "guide_fk", "guide_stats"])
def test_reads_its_tables(spark, name):
    with pytest.raises(Exception, match="PATH_NOT_FOUND"):
        P.QUERIES[name](spark, "/nowhere").count()


def test_only_orders_and_least_lines_are_dealt(spark, small):
    from twigmine.sources import xmlstore as S

    size = "spark.sql.autoBroadcastJoinThreshold"
    before = spark.conf.get(size)
    spark.conf.set(size, "-1")  # Spark takes none of the tables for small
    try:
        plan = S.record_histogram(spark, small)._jdf.queryExecution().executedPlan().toString()
    finally:
        spark.conf.set(size, before)
    assert plan.count("SortMergeJoin") == 1 and plan.count("MapInArrow") == 1


@pytest.mark.parametrize("stretch", [1, 40, 1000])
def test_least_lines_of_stretches(monkeypatch, stretch):
    import pyarrow as pa

    from twigmine.sources import xmlstore as S

    monkeypatch.setattr(S, "STRETCH", stretch)
    rows = [(i * 7 % 11, None if i % 13 == 0 else i % 3, None if i % 17 == 0 else i * 5 % 4, i * i % 9) for i in range(300)]
    names = ["l_orderkey", "l_linenumber", "l_partkey", "l_suppkey"]
    batches = [pa.RecordBatch.from_pylist([dict(zip(names, r, strict=True)) for r in rows[i : i + 25]], pa.schema([(c, pa.int64()) for c in names])) for i in range(0, 300, 25)]
    got = [tuple(r.values()) for b in S._least_lines(iter(batches)) for r in b.to_pylist()]
    order = lambda r: [(x is not None, x or 0) for x in r]
    for key in range(11):
        mine, theirs = [r for r in got if r[0] == key], [r for r in rows if r[0] == key]
        assert min((r[:4] for r in mine), key=order) == min(theirs, key=order) and sum(r[4] for r in mine) == len(theirs)
    assert len(got) == 11 * -(-300 // max(stretch // 25 * 25 + 25 * (stretch % 25 > 0), 25))


@pytest.mark.parametrize("upto", [1, 400, 10_000])
def test_the_first_queries_are_those_of_the_whole_stream(spark, small, upto):
    got = Q.cache_queries(spark, small, upto)
    assert rows_of(got) == rows_of(Q.cache_queries(spark, small).filter(f"seq <= {upto}"))
    plan = got._jdf.queryExecution().optimizedPlan().toString()
    assert "LeftSemi" in plan[plan.index("Window [") :]  # hours that start later are not dealt


@pytest.mark.parametrize("near,bucket", [(0, 1), (1, 7), (8, 1 << 15)])
def test_packed_lines_meet_their_orders_as_rows_do(spark, monkeypatch, near, bucket):
    from twigmine.sources import xmlstore as S

    monkeypatch.setattr(S, "NEAR", near)
    monkeypatch.setattr(S, "BUCKET", bucket)
    keys = [0, 1, 2, 3, 255, 256, 300, -1, -(2**63), 2**63 - 1, 2**40, 5, 5, None]  # one without lines, one twice
    orders = spark.createDataFrame([(k, None if i == 3 else i, 1995 + i % 7, i % 3) for i, k in enumerate(keys)], "o_orderkey bigint, c_name int, o_year int, ee int")
    key = lambda i: [k for k in (*keys[1:-1], 77)][i * 5 % 13]
    lines = [(key(i), None if i % 7 == 0 else i % 3, None if i % 17 == 0 else i * 2**50 % 4001, -i * i % 9) for i in range(400)]
    lines = spark.createDataFrame(lines, "l_orderkey bigint, l_linenumber int, l_partkey bigint, l_suppkey bigint").repartition(3)
    columns = ["o_orderkey", "c_name", "o_year", "ee", "n", "pk", "sk"]
    for some in (lines, lines.limit(0)):
        want = rows_of(S._met_by_row(orders, some).select(columns))
        got = S._met_by_bucket(orders, some).select(columns)
        assert rows_of(got) == want and len(want[1]) == len(keys)
    assert S._met_by_bucket(orders.limit(0), lines).count() == 0


def test_lines_are_dealt_packed(spark, small):
    import numpy as np
    import pyarrow as pa

    from twigmine.sources import xmlstore as S

    plan = S.record_histogram(spark, small)._jdf.queryExecution().executedPlan().toString()
    assert plan.count("hashpartitioning(bucket") == 2 and "hashpartitioning(l_orderkey" not in plan
    at = np.random.default_rng(1)
    n = 30_000
    rows = pa.table([np.sort(at.integers(0, 4 * n, n)), at.integers(1, 8, n), at.integers(0, 1 << 20, n), at.integers(0, 1 << 16, n), at.integers(1, 3, n)], names=list(S.LINE))
    packed = S._packed(rows)
    assert S._unpacked(packed).equals(rows) and len(packed) < 7 * n  # as rows: 52 bytes each, some 19 after Spark's compression
