"""Set-at-a-time operators against the kernels, and registered queries against their SQL."""

import glob
import math
import os

import duckdb
import pandas as pd
import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from picrank.functions import kernel
from picrank.operators import entail, essential, matching, postings, ranking, relations
from picrank.plans import workloads as w
from picrank.sources import pictures
from picrank.streaming import incremental


def plain(df: pd.DataFrame) -> list[tuple]:
    def value(x):
        if x is None or x is pd.NA or x is pd.NaT or (isinstance(x, float) and math.isnan(x)):
            return None
        x = x.item() if hasattr(x, "item") else x
        return round(float(x), 5) if isinstance(x, (int, float)) and not isinstance(x, bool) else x if isinstance(x, bool) else str(x)

    return sorted((tuple(map(value, r)) for r in df[sorted(df.columns)].itertuples(index=False)), key=repr)


@pytest.fixture(scope="module")
def sql(sf):
    c = duckdb.connect()
    for f in glob.glob(f"{sf}/*.parquet"):
        c.sql(f"create view {os.path.basename(f)[:-8]} as select * from '{f}'")
    return c


@pytest.mark.parametrize("name", ["account_objects", "rel_counts_rollup", "above_as_described", "entailed_all", "picture_flags", "closeness", "nonspatial_score", "total_similarity", "matching_gap", "people_total_similarity", "rank_exact_memo", "rank_scan", "rank_estimated_c3", "example1_scores", "star_scores", "monotonicity_check", "work_counters", "entries_saved", "exact_match_essential", "op_join_interval", "op_join_asof", "stream_tumbling"])
def test_query_equals_its_sql(spark, sf, sql, name):
    assert plain(entry.queries()[name](spark, sf).toPandas()) == plain(sql.sql(entry.oracle_sql()[name]).df())


def test_every_oracle_has_its_query():
    assert set(entry.oracle_sql()) <= set(entry.queries())


def rows(df):
    return {(r["owner_id"], r["a"], r["kind"], r["b"]) for r in df.collect()}


def test_closures_on_literal_sets(spark):
    sets = w.literal_sets(spark).where("owner_id <= 5")
    want = {(n, *r) for n, rels in w.LITERALS.items() if n <= 5 for r in kernel.entailed(rels)}
    for engine in ("kernel", "join", "rules"):
        assert rows(entail.entailed(sets, engine)) == want
    directed = {(n, *r) for n, rels in w.LITERALS.items() if n <= 5 for r in kernel.essential(rels, "definition") if r[1] in kernel.DIRECTIONAL}
    assert rows(essential.essential_directional(sets)) == directed


def test_large_owners_go_by_joins(spark, sf):
    closed = relations.extract_relations(pictures.sessions(spark, sf)).where("owner_id % 7 = 0")
    flags = lambda df: {(r["owner_id"], r["a"], r["kind"], r["b"], r["is_essential"]) for r in df.collect()}
    assert flags(essential.flagged(closed, most=20)) == flags(essential.flagged(closed)) == flags(essential.flagged_by_joins(closed))
    assert rows(entail.entailed(essential.essential(closed), most=6)) == rows(closed)


def test_long_chains_are_reduced(spark):
    chain = [(1, i, "above", i + 1) for i in range(1, 270)]
    rels = spark.createDataFrame([*chain, (1, 1, "above", 270)], "owner_id long, a int, kind string, b int")
    assert rows(essential.essential_directional(rels, ("above",))) == set(chain)
    short = rels.where("a <= 40 and b <= 41")
    every = {(1, i, "above", j) for i in range(1, 41) for j in range(i + 1, 42)}
    assert rows(entail.close_directional(short, ("above",))) == every
    assert {(r["owner_id"], r["a"], "above", r["b"]) for r in entail.transitive_closure(short).collect()} == every


def test_scratch_goes(spark, tmp_path):
    from picrank.sources import io

    with io.temporary(spark):
        kept = io.stored(spark.range(3), "kept")
        path = kept.scratch_path.removeprefix("file://").removeprefix("file:")
        assert kept.count() == 3 and os.path.exists(path)
    assert not os.path.exists(path)
    held = io.stored(spark.range(3), "held")
    path = held.scratch_path.removeprefix("file://").removeprefix("file:")
    io.discard(held)
    assert not os.path.exists(path)


def test_proofs(spark):
    sets = entail.entailed(w.literal_sets(spark).where("owner_id <= 5"))
    got = {(r["owner_id"], (r["a"], r["kind"], r["b"]), frozenset((p["a"], p["kind"], p["b"]) for p in r["premises"])) for r in entail.proofs(sets).collect()}
    want = {(n, c, own) for n, rels in w.LITERALS.items() if n <= 5 for c, own in kernel.steps(kernel.entailed(rels))}
    assert got == want


def test_reductions_that_are_not_unique_are_flagged(spark):
    rels = spark.createDataFrame([(1, 1, "inside", 2), (1, 2, "inside", 1), (2, 1, "inside", 2), (2, 1, "overlaps", 2)], "owner_id long, a int, kind string, b int")
    assert {r["owner_id"]: r["unique"] for r in essential.uniqueness(rels).collect()} == {1: False, 2: True}


def test_pruned_postings(spark, sf, tmp_path):
    from picrank.sources import io

    none = spark.createDataFrame([], io.POSTINGS)
    io.write_postings(none, str(tmp_path / "none"))
    assert io.read_postings(spark, str(tmp_path / "none")).count() == 0

    r = w.basket_retrieval(spark, sf, n=2)
    io.write_postings(r.postings, str(tmp_path / "p"))
    keys = r.prepared.entailed.select("type_a", "kind", "type_b")
    got = io.read_postings(spark, str(tmp_path / "p"), keys)
    assert plain(got.select(*r.postings.columns).toPandas()) == plain(r.postings.join(keys.distinct(), ["type_a", "kind", "type_b"], "left_semi").select(*r.postings.columns).toPandas())
    plan = got._jdf.queryExecution().executedPlan().toString()
    assert "PushedFilters: [In(type_a" in plan and "PartitionFilters: [kind" in plan


def test_equal_objects(spark):
    both = spark.createDataFrame([(1, 1, "inside", 2), (1, 2, "inside", 1), (1, 2, "above", 3)], "owner_id long, a int, kind string, b int")
    assert relations.inside_cycles(both).count() == 1
    assert rows(relations.assume_acyclic_inside(both)) == {(1, 1, "inside", 2), (1, 2, "above", 3)}
    assert rows(relations.assume_acyclic_inside(both, "collapse")) == {(1, 1, "above", 3)}
    with pytest.raises(ValueError):
        relations.assume_acyclic_inside(both, "error")


def test_methods_agree_and_estimates_bound(spark, sf):
    r = w.basket_retrieval(spark, sf, n=3)
    memo = ranking.rank_exact(r.prepared, r.assignment, r.postings, 30).toPandas()
    assert plain(memo) == plain(ranking.rank_exact(r.prepared, r.assignment, r.postings, 30, memo=False).toPandas())
    assert plain(memo) == plain(ranking.rank_estimated(r.prepared, r.assignment, r.postings, r.stats, 30, over_fetch=1000).toPandas())
    counted = ranking.counters(r.found(), r.stats)
    exact = ranking.score_exact(r.found(), r.prepared)
    # what is essential in the query or the picture is essential in what the picture satisfies
    low = counted.join(exact, ["query_id", "pic_id"]).where("w_sure > score + 1e-6")
    assert low.count() == 0


def test_monotonicity_of_pictures(spark, sf):
    got = {(r["input"], r["scoring"], r["query_id"]): (r["n_pairs"], r["n_violations"]) for r in entry.queries()["monotonicity_pictures"](spark, sf).collect()}
    assert got["star", "essential_equal", 1] == (3, 1) and got["star", "essential_tiered", 1] == (3, 0)
    assert not any(bad for (_, scoring, _), (_, bad) in got.items() if scoring != "essential_equal")
    for name, r in (("baskets", w.basket_retrieval(spark, sf)), ("simulated", w.synthetic_retrieval(spark, sf))):
        known = {(x["query_id"], x["rel_ord"]): (x["a"], x["kind"], x["b"]) for x in r.prepared.entailed.collect()}
        own = {}
        for x in r.found().collect():
            own.setdefault((x["query_id"], x["pic_id"]), set()).add(known[x["query_id"], x["rel_ord"]])
        for q in {q for q, _ in known}:
            size = {s: len(kernel.essential(s)) for s in {frozenset(s) for (x, _), s in own.items() if x == q}}
            pairs = [(s, t) for s in size for t in size if s <= t]
            assert got[name, "essential_equal", q] == (len(pairs), sum(size[s] > size[t] for s, t in pairs))
            assert all(got[name, scoring, q][0] == len(pairs) for scoring in ("all_satisfied", "explicit_only", "essential_tiered"))


def test_streams_of_several_unordered_files(spark, sf, tmp_path):
    events = spark.read.parquet(f"{sf}/events.parquet")
    for part, seed in ((events.where("event_id % 3 = 2"), 1), (events.where("event_id % 3 = 0"), 2), (events.where("event_id % 3 = 1"), 3)):
        part.orderBy(F.rand(seed)).coalesce(1).write.mode("append").parquet(f"{tmp_path}/events.parquet")
    objects = pictures.session_objects(events)
    want = postings.build_postings(objects, relations.extract_relations(objects, incremental.KINDS))
    assert plain(incremental.stream_incremental_postings(spark, str(tmp_path)).toPandas()) == plain(want.toPandas())


def test_stream_dedup_of_files_out_of_time_order(spark, sf, tmp_path):
    events = spark.read.parquet(f"{sf}/events.parquet")
    for k, part in enumerate((events.where("event_id % 2 = 0").orderBy(F.desc("ts")).limit(50), events.orderBy("ts").limit(300), events)):
        part.coalesce(1).write.mode("append").parquet(f"{tmp_path}/events.parquet")
        for f in glob.glob(f"{tmp_path}/events.parquet/part-*.parquet"):
            if os.path.getmtime(f) > 1000:
                os.utime(f, (k + 1, k + 1))  # files are taken by their time
    got = incremental.stream_dedup(spark, str(tmp_path))
    assert plain(got.toPandas()) == plain(events.select("event_id", "user_id").toPandas())


def test_late_rows_and_open_pictures_over_files(spark, tmp_path):
    rows = [[(1, 1, "2024-01-02 10:00:00", 1.0), (2, 1, "2024-01-02 12:00:00", 2.0)], [(3, 1, "2024-01-02 09:30:00", 4.0), (4, 2, "2024-01-02 11:00:00", 8.0)], [(5, 1, "2024-01-02 13:00:00", 16.0)]]
    for k, own in enumerate(rows):
        spark.createDataFrame(own, "event_id long, user_id long, ts string, value double").withColumn("ts", F.to_timestamp("ts")).coalesce(1).write.mode("append").parquet(f"{tmp_path}/events.parquet")
        for f in glob.glob(f"{tmp_path}/events.parquet/part-*.parquet"):
            if os.path.getmtime(f) > 1000:
                os.utime(f, (k + 1, k + 1))
    late = incremental.late_rows(incremental.event_stream(spark, str(tmp_path)), 7200).orderBy("batch").collect()
    assert [(r["n"], r["n_late"]) for r in late] == [(2, 0), (2, 1), (1, 0)]
    got = {r["pic_id"]: (r["n"], r["total"]) for r in incremental.stream_open_pictures(spark, str(tmp_path)).collect()}
    assert got[202] == (1, 8.0) and got[102][0] >= 3


def test_capture_depth_of_ties(spark):
    exact = [(1, p, s) for p, s in ((1, 5.0), (2, 4.0), (3, 4.0), (4, 4.0), (5, 1.0))]
    estimated = [(1, p, e) for p, e in ((1, 9.0), (5, 8.0), (4, 7.0), (2, 6.0), (3, 6.0))]
    exact, estimated = spark.createDataFrame(exact, "query_id int, pic_id long, score double"), spark.createDataFrame(estimated, "query_id int, pic_id long, estimate double")
    from picrank.operators import measures

    depth = lambda ties, us=(1, 2, 3): [r["depth"] for r in measures.capture_depth(exact, estimated, us, ties).orderBy("u").collect()]
    assert depth("pic_id") == [1, 4, 5] and depth("optimistic") == [1, 3, 4] and depth("pessimistic") == [1, 5, 5]
    recall = {(r["u"], r["c"]): r["recall"] for r in measures.recall_at(exact, estimated, (2,), (1.0, 2.0)).collect()}
    assert recall == {(2, 1.0): 0.5, (2, 2.0): 1.0}


def test_simulated_experiment_needs_three_times_as_many(spark, sf):
    """As published: with ties in the estimate's favour, three times u pictures hold the u best for u up to 30."""
    got = {r["u"]: r for r in entry.queries()["over_fetch_optimistic"](spark, sf).collect()}
    assert all(got[u]["within_3u"] == got[u]["n_queries"] == 10 for u in (10, 20, 30))


def test_profiles_are_the_published_ones(spark, sf):
    from picrank.plans import profiles

    assert [profiles.profile(q) for q in profiles.queries().values()] == profiles.PROFILES
    assert [kernel.essential(profiles.implied(q)) == frozenset(q) for q in profiles.queries().values()] == [True] * 10
    found = profiles.search((7, 6, 12), 400)
    assert sorted(found) == sorted(profiles.queries()[4])


def test_bucketed_postings_join_without_a_shuffle(spark, sf):
    from picrank.sources import io

    r = w.basket_retrieval(spark, sf, n=1)
    name = "picrank_bucketed_postings"
    spark.sql(f"DROP TABLE IF EXISTS {name}")
    io.write_bucketed_postings(r.postings, name, 4)
    try:
        held = spark.table(name)
        assert held.count() == r.postings.count()
        sizes = held.groupBy("pic_id").agg(F.count("*").alias("n"))
        assert "Exchange hashpartitioning" not in sizes._jdf.queryExecution().executedPlan().toString()
        assert plain(sizes.toPandas()) == plain(r.stats.select("pic_id", F.col("m_all").alias("n")).toPandas())
    finally:
        spark.sql(f"DROP TABLE IF EXISTS {name}")


def test_no_driver_loop_over_too_many_queries(spark, sf, monkeypatch):
    from picrank.operators import scoring

    monkeypatch.setattr(scoring, "MOST_STATED", 3)
    with pytest.raises(ValueError, match="in parts"):
        w.basket_retrieval(spark, sf, n=2)


def test_exact_matches_by_brute_force(spark, sf):
    from picrank.operators import applications

    r = w.basket_retrieval(spark, sf, n=4, max_objects=4)
    got = {(x["query_id"], x["pic_id"]): x["n_matchings"] for x in applications.exact_matches(r.q_objects, r.q_rels, r.objects, r.rels).collect()}
    kinds, facts, asked, sought = {}, {}, {}, {}
    for x in r.objects.collect():
        kinds.setdefault(x["pic_id"], {})[x["obj_id"]] = x["obj_type"]
    for x in r.rels.collect():
        facts.setdefault(x["owner_id"], set()).add((x["a"], x["kind"], x["b"]))
    for x in r.q_objects.collect():
        sought.setdefault(x["query_id"], {})[x["q_obj"]] = x["obj_type"]
    for x in r.q_rels.collect():
        asked.setdefault(x["query_id"], set()).add((x["a"], x["kind"], x["b"]))
    want = {}
    for q, types in sought.items():
        for pic, own in kinds.items():
            n = 0
            for m in kernel.exhaustive_matchings(list(types), {a: [o for o, t in own.items() if t == types[a]] for a in types}):
                if None not in m.values():
                    n += kernel.canonical((m[a], k, m[b]) for a, k, b in asked.get(q, ())) <= facts.get(pic, set())
            if n:
                want[q, pic] = n
    assert got == want and len(want) >= 4


def test_transfer_of_pages(spark, sf):
    got = entry.queries()["transfer_dom"](spark, sf).agg(F.sum("n_closed").alias("a"), F.sum("n_sent").alias("b"), F.sum("n_wrong").alias("c")).first()
    assert got["c"] == 0 and 0 < got["b"] < got["a"]


def test_all_matchings(spark):
    pairs = {(1, 1): 1.0, (1, 2): 0.5, (2, 1): 0.25, (2, 3): 2.0, (3, 3): 0.75}
    close = spark.createDataFrame([(1, 9, q, o, c) for (q, o), c in pairs.items()], "query_id int, pic_id long, q_obj int, obj_id int, closeness double")
    got = {}
    for r in matching.all_matchings(close).collect():
        got.setdefault(r["matching"], set()).add((r["q_obj"], r["obj_id"]))
    by_q = {q: [o for p, o in pairs if p == q] for q in (1, 2, 3)}
    want = {frozenset((q, o) for q, o in m.items() if o is not None) for m in kernel.exhaustive_matchings([1, 2, 3], by_q)}
    assert {frozenset(m) for m in got.values()} | {frozenset()} == want and len(got) == len(want) - 1
    with pytest.raises(Exception, match="factorial"):
        matching.all_matchings(close, max_objects=2).collect()


def test_estimator_edges(spark):
    made = spark.createDataFrame([(2, 1, 2, 10, 4), (4, 1, 3, 10, 4), (2, 1, 0, 10, 4), (0, 0, 5, 7, 3)], "n_pic int, n_qry int, n_rest int, m_all int, m_ess int")
    got = made.select(F.round(ranking.closed_form(0.1), 6).alias("a"), F.round(ranking.step_by_step(0.1), 6).alias("b")).collect()
    assert [x["a"] for x in got] == [x["b"] for x in got]
    assert [x["a"] for x in got][:3] == [3.9353, 5.0, 3.0]


def test_ties(spark):
    tied = spark.createDataFrame([(1, p, s) for p, s in ((1, 5.0), (2, 5.0), (3, 4.0))], "query_id int, pic_id long, score double")
    assert ranking.top(tied, 1).count() == 1
    assert ranking.top(tied, 1, "optimistic").count() == 2
    assert ranking.top(tied, 1, "pessimistic").count() == 0


def test_scan_is_pruned(spark, sf):
    plan = pictures.baskets(spark, sf)._jdf.queryExecution().executedPlan().toString()
    assert "l_quantity" in plan and "l_tax" not in plan


def test_tag_spans():
    got = pictures.tag_spans("<div class='x'><p>a<br>b</p></div>")
    assert [(t, d) for t, _, _, _, d in got] == [("div", 0), ("p", 1), ("br", 2)]
    assert pictures.tag_spans(None) == []


def test_entry(spark):
    assert entry.entry(spark).count() > 0


def test_outside_closure_writes_no_paths_of_small_owners(spark, monkeypatch):
    sets = w.literal_sets(spark).where("owner_id <= 5")
    want = {(n, *r) for n, rels in w.LITERALS.items() if n <= 5 for r in kernel.entailed(rels) if r[1] == "outside"}
    rows = lambda df: {(r["owner_id"], r["a"], r["kind"], r["b"]) for r in df.collect()}
    assert rows(entail.outside_closed(sets, most=3)) == want  # one by joins, the others by calls
    monkeypatch.setattr(entail, "product_paths", None)
    assert rows(entail.outside_closed(sets)) == want


def test_tier_counts_reduces_each_distinct_set_once(spark, sf, monkeypatch):
    from picrank.plans import queries as core

    seen, real = [], core.exact_key
    monkeypatch.setattr(core, "exact_key", lambda sets, prepared: seen.append(sets) or real(sets, prepared))
    assert core.QUERIES["tier_counts"](spark, sf).count()
    (sets,) = seen
    assert "pic_id" not in sets.columns and sets.count() == sets.distinct().count()


def test_monotonicity_joins_the_sets_once_for_all_scores(spark):
    from picrank.operators import measures

    sets = spark.createDataFrame([(1, 1, 1.0, [1]), (1, 3, 0.5, [2]), (1, 7, 3.0, [1]), (2, 1, 1.0, [1])], "query_id int, s0 long, up double, tiers array<int>")
    got = {r["query_id"]: (r["n_pairs"], r["up"], r["tiers"]) for r in measures.violations_by(sets, ["up", "tiers"]).collect()}
    assert got == {1: (6, 1, 1), 2: (1, 0, 0)}


def test_open_pictures_take_a_call_for_a_bucket_and_close_one_by_one(spark, tmp_path):
    files = [[(1, "2024-01-02 10:00:00", 1.0), (2, "2024-01-02 11:00:00", 2.0), (None, "2024-01-02 11:00:00", 5.0)], [(2, "2024-01-03 12:00:00", 4.0), (1, "2024-01-05 12:00:00", None)], [(3, "2024-01-09 13:00:00", 16.0)]]
    for k, own in enumerate(files):
        spark.createDataFrame(own, "user_id long, ts string, value double").withColumn("ts", F.to_timestamp("ts")).coalesce(1).write.mode("append").parquet(f"{tmp_path}/events.parquet")
        for f in glob.glob(f"{tmp_path}/events.parquet/part-*.parquet"):
            if os.path.getmtime(f) > 1000:
                os.utime(f, (k + 1, k + 1))
    stream = incremental.open_pictures(incremental.event_stream(spark, str(tmp_path)), buckets=1)
    path = f"{tmp_path}/out"
    write = lambda df, n: df.write.mode("overwrite").parquet(f"{path}/batch={n}")
    stream.writeStream.outputMode("update").option("checkpointLocation", f"{tmp_path}/state").trigger(availableNow=True).foreachBatch(write).start().awaitTermination()
    got = sorted(((r["pic_id"] or 0, r["n"], r["total"], r["closed"]) for r in spark.read.schema("pic_id long, n long, total double, closed boolean, batch long").parquet(path).collect()))
    once = {(0, 1, 5.0), (102, 1, 1.0), (105, 1, 0.0), (202, 1, 2.0), (203, 1, 4.0), (309, 1, 16.0)}
    assert {x[:3] for x in got} == once and [x[:3] for x in got if not x[3]] == sorted(once)
    assert {x[:3] for x in got if x[3]} >= {(0, 1, 5.0), (102, 1, 1.0), (202, 1, 2.0)}


@pytest.mark.parametrize("name", ["literal_entailed", "literal_essential", "sql_functions", "op_recursive_cte"])
def test_queries_read_a_given_table(spark, sf, name):
    got = entry.queries()[name](spark, sf)
    con = duckdb.connect()
    for table in ("events", "lineitem"):
        con.sql(f"CREATE VIEW {table} AS SELECT * FROM '{sf}/{table}.parquet'")
    want = con.sql(entry.oracle_sql()[name])
    assert got.columns == want.columns
    rows = sorted(tuple(r) for r in got.collect())
    assert len(rows) > 5 and rows == sorted(want.fetchall())


def test_joins_close_owners_in_lots(spark, monkeypatch):
    sets = w.literal_sets(spark).where("owner_id <= 5")
    want = {(n, *r) for n, rels in w.LITERALS.items() if n <= 5 for r in kernel.entailed(rels)}
    seen, real = [], entail._lot_by_joins
    monkeypatch.setattr(entail, "LOT", 5)
    monkeypatch.setattr(entail, "_lot_by_joins", lambda own: seen.append(own.scratch_path) or real(own))
    assert rows(entail.entailed(sets, "join")) == want and len(seen) > 1
    assert not any(os.path.exists(path.removeprefix("file://")) for path in seen)


@pytest.mark.parametrize("name", ["example1_scores", "monotonicity_check", "star_scores", "people_total_similarity"])
def test_examples_score_the_pictures_of_a_given_table(spark, sf, sql, tmp_path, name):
    got = entry.queries()[name](spark, sf)
    want = sql.sql(entry.oracle_sql()[name])
    assert got.columns == want.columns
    rows = got.toPandas()
    assert plain(rows) == plain(want.df()) and (len(rows) > 100 or (rows.get("n_pairs", 0) > 100).all())
    with pytest.raises(Exception, match="PATH_NOT_FOUND"):  # where there are no tables there is no answer
        entry.queries()[name](spark, str(tmp_path)).collect()


def test_row_example_by_hand(spark):
    want = {"all_satisfied": (3, 3), "explicit_only": (3, 3), "essential_equal": (2, 3), "essential_tiered": (2, 2.5)}
    q_rels, facts = w.row_example(spark)
    for scoring, scores in want.items():
        assert tuple(r["score"] for r in w.score_literals(q_rels, facts, scoring).orderBy("pic_id").collect()) == scores


def test_days_that_hold_the_row_score_as_the_example(spark, tmp_path):
    at = lambda kind, minute, k: (kind, f"2024-01-02 10:{minute:02}:00", f'{{"k": {k}}}')
    # the second day's purchase comes before its click; the third day satisfies nothing
    days = {1: [at("view", 0, 5), at("click", 10, 5), at("purchase", 20, 5), at("view", 30, 5)], 2: [at("view", 0, 5), at("purchase", 2, 5), at("click", 10, 5), at("signup", 11, 9), at("error", 12, 1)], 3: [at("view", 0, 5)]}
    rows = [(n * 10 + i, n, ts, kind, 1.0, props) for n, own in days.items() for i, (kind, ts, props) in enumerate(own)]
    spark.createDataFrame(rows, "event_id long, user_id long, ts string, event_type string, value double, props string").withColumn("ts", F.to_timestamp("ts")).coalesce(1).write.parquet(f"{tmp_path}/events.parquet")
    got = {(r["pic_id"], r["scoring"]): r["score"] for r in entry.queries()["example1_scores"](spark, str(tmp_path)).collect()}
    assert {s: got[102, s] for s in ("all_satisfied", "explicit_only", "essential_equal", "essential_tiered")} == {"all_satisfied": 3, "explicit_only": 3, "essential_equal": 2, "essential_tiered": 2}
    assert {s: got[202, s] for s in ("all_satisfied", "explicit_only", "essential_equal", "essential_tiered")} == {"all_satisfied": 3, "explicit_only": 3, "essential_equal": 3, "essential_tiered": 2.5}
    assert {p for p, _ in got} == {102, 202}


def test_monotonicity_of_stars_by_brute_force(spark, sf):
    star = [(i, "left_of", 4) for i in (1, 2, 3)] + [(4, "left_of", j) for j in (5, 6, 7)]
    known = kernel.entailed(star)
    weight = kernel.tier_weights(kernel.tiers(known := frozenset(r for r in known if r[1] != "outside")))
    boxes = {}
    for x in pictures.accounts(spark, sf).collect():
        boxes.setdefault(x["pic_id"], []).append((x["x1"], x["obj_id"], tuple(x[c] for c in pictures.BOX)))
    placed = [{i: box for i, (_, _, box) in enumerate(sorted(own)[:7], 1)} for own in boxes.values()]
    sets = {kernel.relations_of_boxes(own) & known for own in placed} - {frozenset()}
    core = {s: [weight[r] for r in kernel.essential(s)] for s in sets}
    pairs = [(s, t) for s in sets for t in sets if s <= t]
    want = {"essential_equal": sum(len(core[s]) > len(core[t]) for s, t in pairs), "essential_tiered": sum(sum(core[s]) > sum(core[t]) + 1e-9 for s, t in pairs), "all_satisfied": 0}
    got = {r["scoring"]: (r["n_pairs"], r["n_violations"]) for r in entry.queries()["monotonicity_check"](spark, sf).collect()}
    assert got == {s: (len(pairs), n) for s, n in want.items()} and want["essential_tiered"] == 0 < want["essential_equal"]


def test_star_by_hand(spark):
    for n, m in w.STARS:
        q_rels, facts = w.star(spark, n, m)
        for scoring, without in (("essential_equal", n * m), ("essential_tiered", n * m / (1 + n * m))):
            got = [r["score"] for r in w.score_literals(q_rels, facts, scoring).orderBy("pic_id").collect()]
            assert got == pytest.approx([n + m, without])


def test_customers_score_as_the_star_and_as_one_without_its_hub(spark, tmp_path):
    # orders of no length in a row; the second customer's third one lasts from March into June, over its neighbours
    row = [(1, 100.0), (3, 100.0), (5, 100.0), (7, 100.0), (9, 100.0)]
    own = {1: row, 2: [(1, 100.0), (4, 100.0), (3, 180_000.0), (7, 100.0), (9, 100.0)], 3: [(5, 100.0), (5, 100.0)]}
    rows = [(c * 10 + i, c, "F", price, f"1997-{month:02}-01", "5-LOW") for c, orders in own.items() for i, (month, price) in enumerate(orders)]
    orders = spark.createDataFrame(rows, "o_orderkey long, o_custkey long, o_orderstatus string, o_totalprice double, d string, o_orderpriority string").withColumn("o_orderdate", F.to_timestamp("d")).drop("d")
    orders.coalesce(1).write.parquet(f"{tmp_path}/orders.parquet")
    got = {(r["scoring"], r["pic_id"]): r["score"] for r in entry.queries()["star_scores"](spark, str(tmp_path)).where("n = 2 and m = 2").collect()}
    # second customer, from left to right: 30-30, 90-180, 120-120, 210-210, 270-270; all but the second and third in a row
    assert got == {("essential_equal", 1): 4, ("essential_tiered", 1): 4, ("essential_equal", 2): 5, ("essential_tiered", 2): 3.4}


def test_people_by_hand(spark):
    got = {r["pic_id"]: (r["object_score"], r["nonspatial_score"], r["spatial_score"]) for r in w.score_people(*w.people_example(spark)).collect()}
    build = round(2 * math.log(1.5), 6)
    assert got == {1: (build, round(math.log(3), 6), 1.0), 2: (0.0, 0.0, 1.0), 3: (build, 0.0, 0.0)}


def test_the_scene_of_two_lines_is_most_like_itself(spark, sf):
    q_objects, objects, q_rels, _, asked, facts = w.two_lines(spark, sf)
    assert q_objects.count() == 2 and q_rels.where("kind = 'left_of'").count() == 1 and asked.count() >= 1
    own = objects.join(facts.select("pic_id").distinct(), "pic_id").groupBy("pic_id").agg(F.count("*").alias("n"), F.min("x2").alias("e"), F.max("x1").alias("s"), F.countDistinct("obj_type").alias("t")).where("n = 2 and t = 2 and e < s").agg(F.min("pic_id")).first()[0]
    got = {r["pic_id"]: r for r in entry.queries()["people_total_similarity"](spark, sf).collect()}
    assert set(got) == {r["pic_id"] for r in objects.join(q_objects.select("obj_type").distinct(), "obj_type").collect()}
    assert got[own]["score"] == max(r["score"] for r in got.values()) and got[own]["nonspatial_score"] > 0 and got[own]["spatial_score"] >= 1


def test_columns_give_the_sets(monkeypatch):
    """Deduction and reduction in columns against the rules, on sets of every kind, contradictory ones among them."""
    import random

    import numpy as np

    names, rnd = (*kernel.KINDS, *kernel.INVERSES), random.Random(5)
    columns = lambda rels: (np.array([r[0] for r in rels], np.int32), np.array([names.index(r[1]) for r in rels], np.int8), np.array([r[2] for r in rels], np.int32))
    as_set = lambda found: frozenset((a, names[k], b) for a, k, b in zip(*[x.tolist() for x in found], strict=True))
    for _ in range(200):
        n = rnd.randint(2, 7)
        rels = [(rnd.randint(1, n), rnd.choice(names), rnd.randint(1, n)) for _ in range(rnd.randint(1, 12))]
        closed = kernel.entailed(rels)
        assert as_set(kernel.entailed_columns(*columns(rels))) == closed
        assert as_set(kernel.essential_columns(*columns(list(closed)))) == closed - {c for c, _ in kernel.steps(closed)}
        described = kernel.entailed_by_graph(rels, repaired=False)
        monkeypatch.setattr(kernel, "MATRICES", 1)
        assert kernel.entailed_by_graph(rels, repaired=False) == described or not kernel.canonical(rels)
        monkeypatch.undo()


def test_pages_of_many_elements_take_one_call(spark, monkeypatch):
    """A page of 450 elements has over GROUPED relationships: rules by joins would make rows of all triples of them."""
    from picrank.operators import applications, essential

    objects = spark.range(450).select(F.lit(1).cast("bigint").alias("pic_id"), (F.col("id") + 1).cast("int").alias("obj_id"), *[(F.col("id") * 3 + k).cast("int").alias(f"x{k}") for k in (1, 2)], *[F.lit(0).alias(c) for c in ("y1", "y2", "z1", "z2")])
    rels = relations.extract_relations(objects).localCheckpoint()
    assert rels.count() > entail.GROUPED

    def never(closed):
        raise AssertionError("by joins")

    monkeypatch.setattr(essential, "flagged_by_joins", never)
    got = [tuple(r) for r in applications.transfer(rels).collect()]
    assert got == [(1, 450 * 449, 449, 450 * 449, 0)]


def test_transfer_counts_what_is_wrong(spark):
    """Sets that are no boxes': rows on one side only count as often as they are there."""
    from picrank.operators import applications

    rows = [(1, 1, "above", 2), (1, 2, "above", 3), (2, 1, "inside", 70), (2, 1, "inside", 70), (2, 1, "overlaps", 70), (3, 1, "above", 2), (3, 1, "above", 2), (3, 2, "above", 1)]
    closed = spark.createDataFrame(rows, "owner_id long, a int, kind string, b int").localCheckpoint()
    want = {}
    for owner in (1, 2, 3):
        own = [r[1:] for r in rows if r[0] == owner]
        sent = kernel.essential(own)
        back = kernel.entailed(sent)
        want[owner] = (len(own), len(sent), len(back), sum(r not in back for r in own) + sum(r not in own for r in back))
    assert {r[0]: tuple(r[1:]) for r in applications.transfer(closed).collect()} == want


def test_paths_kept_by_joins_are_facts(spark, sf, monkeypatch):
    """Joins that close directional kinds keep no row that is no fact, whatever the lengths of the chains."""
    rows = [(1, n, "above", n + 1) for n in range(1, 40)] + [(2, 1, "above", 2), (2, 2, "overlaps", 3), (2, 3, "inside", 4), (2, 4, "above", 5), (2, 6, "inside", 5), (2, 7, "inside", 1)]
    rels = spark.createDataFrame(rows, "owner_id long, a int, kind string, b int")
    most, cut = [0], entail._cut

    def counted(df):
        out = cut(df)
        most[0] = max(most[0], out.where("owner_id = 1").count())
        return out

    monkeypatch.setattr(entail, "_cut", counted)
    got = {tuple(r) for r in entail.close_directional(rels).collect()}
    want = {(o, *r) for o in (1, 2) for r in kernel.entailed([x[1:] for x in rows if x[0] == o]) if r[1] == "above"}
    assert got == want and most[0] == 40 * 39 // 2
