"""Every registered query of the reference's own methods: name -> (spark, sf_dir) -> DataFrame."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import kernel
from ..operators import applications, entail, essential, matching, measures, postings, ranking, relations
from ..operators.scoring import SCORINGS, exact_key, prepare_query, satisfied_sets, score_sets
from ..sources import io, pictures
from ..sources.io import stored
from . import workloads as w

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}

FLAT_BASKET = ["pic_id", "obj_id", "obj_type", *pictures.BOX]


def query(f: Query) -> Query:
    QUERIES[f.__name__] = f
    return f


def basket_rels(spark: SparkSession, d: str, kinds=kernel.KINDS) -> DataFrame:
    return relations.extract_relations(pictures.baskets(spark, d), kinds)


# ---------------------------------------------------------------- objects and relationships


@query
def basket_objects(spark, d):
    o = pictures.baskets(spark, d)
    return o.select(*FLAT_BASKET, F.element_at("cat_attrs", "brand").alias("brand"), F.element_at("num_attrs", "quantity").alias("quantity"))


@query
def account_objects(spark, d):
    return pictures.accounts(spark, d).select(*FLAT_BASKET)


@query
def session_objects(spark, d):
    return pictures.sessions(spark, d).select(*FLAT_BASKET)


@query
def synthetic_objects(spark, d):
    return pictures.synthetic(spark, d).select(*FLAT_BASKET)


@query
def dom_objects(spark, d):
    return pictures.dom(spark, d).select(*FLAT_BASKET)


def _extract(kind: str) -> None:
    def run(spark, d):
        return basket_rels(spark, d, (kind,))

    QUERIES[f"rel_extract_{kind}"] = run


for _kind in kernel.KINDS:
    _extract(_kind)


@query
def rel_counts_rollup(spark, d):
    o = pictures.baskets(spark, d)
    return relations.relation_counts(relations.extract_relations(o), o)


@query
def inconsistent_owners(spark, d):
    return relations.check_consistency(entail.entailed(w.literal_sets(spark)))


@query
def inside_cycles(spark, d):
    return relations.inside_cycles(inside_both_ways(spark, d))


def inside_both_ways(spark, d) -> DataFrame:
    """Accounts with equal boxes inside each other, and a literal set that is so."""
    found = relations.extract_relations(pictures.accounts(spark, d), ("inside",), on_cycle="both")
    return found.unionByName(w.literal_sets(spark).where("owner_id = 8"))


@query
def reduction_unique(spark, d):
    return essential.uniqueness(inside_both_ways(spark, d))


# ---------------------------------------------------------------- deduction: stated sets are the pictures' reductions


def stated(spark, d) -> DataFrame:
    return stored(essential.essential(basket_rels(spark, d)), "stated")


@query
def inside_closure(spark, d):
    return entail.close_inside(stated(spark, d))


@query
def overlaps_closure(spark, d):
    s = stated(spark, d)
    return entail.close_overlaps(s, entail.close_inside(s))


@query
def outside_closure(spark, d):
    return entail.outside_closed(stated(spark, d))


@query
def above_product_graph(spark, d):
    return entail.close_directional(stated(spark, d), ("above",))


@query
def above_as_described(spark, d):
    return entail.close_directional(stated(spark, d), ("above",), automaton="as_described")


@query
def above_rule_engine(spark, d):
    s = stated(spark, d).where("kind in ('above', 'inside', 'overlaps')")
    return entail.entail_by_rules(s).where("kind = 'above'").select("owner_id", "a", "kind", "b")


@query
def plain_closure(spark, d):
    return entail.transitive_closure(stated(spark, d).where("kind = 'above'"))


@query
def entailed_all(spark, d):
    return entail.entailed(stated(spark, d))


@query
def entailed_by_joins(spark, d):
    return entail.entailed(stated(spark, d), engine="join")


@query
def proofs(spark, d):
    """Conclusions with their premises, in one text in order."""
    found = entail.proofs(basket_rels(spark, d, w.RANKED_KINDS)).where("kind <> 'outside'")
    text = F.transform("premises", lambda p: F.concat_ws(" ", p["a"].cast("string"), p["kind"], p["b"].cast("string")))
    return found.select("owner_id", "a", "kind", "b", F.array_join(F.array_sort(text), ";").alias("premises"))


@query
def derivations(spark, d):
    return entail.derivations(basket_rels(spark, d)).select("owner_id", "a", "kind", "b")


def stated_days(spark, d) -> DataFrame:
    return stored(essential.essential(relations.extract_relations(pictures.sessions(spark, d))), "stated-days")


@query
def literal_entailed(spark, d):
    """What the reductions of users' days imply."""
    return entail.entailed(stated_days(spark, d))


@query
def literal_essential(spark, d):
    """Users' days reduced by longest paths."""
    return essential.essential(relations.extract_relations(pictures.sessions(spark, d)), engine="longest_path")


# ---------------------------------------------------------------- reduction


def _reduced(kind: str) -> None:
    def run(spark, d):
        return essential.essential(basket_rels(spark, d)).where(F.col("kind") == kind)

    QUERIES[f"essential_{kind}_closed"] = run


for _kind in kernel.KINDS:
    _reduced(_kind)


@query
def essential_outside_closed(spark, d):
    """Without directional facts, which imply them all, some facts of `outside` are essential."""
    return essential.essential(basket_rels(spark, d, ("inside", "overlaps", "outside"))).where("kind = 'outside'")


@query
def essential_raw_longest_path(spark, d):
    """Sets as they are stated, not closed: samples of simulated scenes."""
    drawn = pictures.synthetic(spark, d, 11_000)
    sample = stored(pictures.stated_sample(relations.extract_relations(drawn, w.RANKED_KINDS), 7), "sample")
    return essential.essential_directional(sample, ("above",))


@query
def essential_definition(spark, d):
    return essential.essential(relations.extract_relations(pictures.sessions(spark, d)), engine="definition")


@query
def picture_flags(spark, d):
    return essential.flagged(basket_rels(spark, d))


@query
def picture_flags_by_joins(spark, d):
    return essential.flagged_by_joins(basket_rels(spark, d))


@query
def pic_stats(spark, d):
    o = pictures.baskets(spark, d)
    return postings.build_pic_stats(postings.build_postings(o, relations.extract_relations(o)))


@query
def compress_restore(spark, d):
    return applications.restore(applications.compress(relations.extract_relations(pictures.accounts(spark, d))))


@query
def compress_restore_basket(spark, d):
    return applications.restore(applications.compress(basket_rels(spark, d)))


@query
def transfer_account(spark, d):
    return applications.transfer(stored(relations.extract_relations(pictures.accounts(spark, d)), "closed"))


@query
def transfer_dom(spark, d):
    return applications.transfer(stored(relations.extract_relations(pictures.dom(spark, d)), "closed"))


@query
def compression_ratio(spark, d):
    return measures.compression_ratio(essential.flagged(basket_rels(spark, d)))


# ---------------------------------------------------------------- matching


@query
def attr_idf(spark, d):
    return matching.attr_idf(pictures.baskets(spark, d)).select("attr", "value", "df", F.round("idf", 6).alias("idf"))


@query
def closeness(spark, d):
    return w.basket_retrieval(spark, d).close.select("query_id", "q_obj", "pic_id", "obj_id", F.round(F.col("closeness").cast("decimal(20,9)"), 6).cast("double").alias("closeness"))


@query
def assignment_argmax(spark, d):
    return matching.assign(w.basket_retrieval(spark, d).close, "share").select("query_id", "q_obj", "pic_id", "obj_id")


@query
def assignment_injective(spark, d):
    return w.basket_retrieval(spark, d).assignment.select("query_id", "q_obj", "pic_id", "obj_id")


@query
def assignment_greedy(spark, d):
    return matching.assign(w.basket_retrieval(spark, d).close, "greedy").select("query_id", "q_obj", "pic_id", "obj_id")


@query
def ambiguous_assignments(spark, d):
    """With status as the only attribute, closeness ties."""
    return matching.ambiguous(w.account_retrieval(spark, d, scales={}).close)


@query
def object_score(spark, d):
    return matching.object_score(w.basket_retrieval(spark, d).assignment)


def _nonspatial(spark, d, r):
    facts = pictures.nonspatial_relations(spark, d)
    asked = facts.join(F.broadcast(w.picks(r.objects)), "pic_id").select("query_id", "a", "verb", "b")
    return matching.nonspatial_score(asked, r.assignment, facts, matching.verb_idf(facts, r.objects))


@query
def nonspatial_score(spark, d):
    return _nonspatial(spark, d, w.basket_retrieval(spark, d))


@query
def total_similarity(spark, d):
    r = w.basket_retrieval(spark, d)
    return ranking.total_similarity(matching.object_score(r.assignment), _nonspatial(spark, d, r), ranking.score_exact(r.found(), r.prepared))


@query
def matching_gap(spark, d):
    """The similarity over one maximal matching beside that over all matchings, for queries of up to six objects."""
    r = w.basket_retrieval(spark, d, "all_satisfied", max_objects=6)
    none = spark.createDataFrame([], "query_id int, pic_id long, nonspatial_score double")
    restricted = ranking.total_similarity(matching.object_score(r.assignment), none, ranking.score_exact(r.found(), r.prepared)).select("query_id", "pic_id", "score")
    return measures.matching_gap(restricted, ranking.exhaustive_similarity(r.prepared, r.close, r.postings, 6), 10)


@query
def people_total_similarity(spark, d):
    """The similarity of orders to a scene of two lines, as that of pictures to a scene of two people: by objects and
    their one attribute, by the non-spatial relationships and by the spatial ones."""
    return w.score_people(*w.two_lines(spark, d))


# ---------------------------------------------------------------- scoring


def _scored(scoring: str) -> None:
    def run(spark, d):
        # queries by example state all that they imply; the simulated ones do not
        r = (w.synthetic_retrieval if scoring == "explicit_only" else w.basket_retrieval)(spark, d, scoring)
        return ranking.score_exact(r.found(), r.prepared)

    QUERIES[f"score_{scoring}"] = run


for _scoring in ("all_satisfied", "explicit_only", "essential_equal", "essential_tiered"):
    _scored(_scoring)


@query
def query_tiers(spark, d):
    return w.basket_retrieval(spark, d).prepared.entailed.select("query_id", "a", "kind", "b", "tier")


@query
def tier_weights(spark, d):
    return w.basket_retrieval(spark, d, "essential_tiered").prepared.entailed.groupBy("query_id", "tier").agg(F.count("*").alias("n"), F.first("weight").alias("weight"))


@query
def tier_counts(spark, d):
    """The exact form of tiered scores, for weights too small for doubles: essential satisfied relationships by tier."""
    r = w.basket_retrieval(spark, d, "essential_tiered")
    sets = stored(satisfied_sets(r.found(), r.prepared.words), "sets")
    key = [c for c in sets.columns if c != "pic_id"]
    counted = exact_key(sets.select(*key).distinct(), r.prepared)  # each distinct set once
    return sets.join(counted, key).select("query_id", "pic_id", F.posexplode("counts").alias("tier", "n")).where("n > 0")


@query
def example1_scores(spark, d):
    """Users' days against the query of the scoring example, scored in four ways side by side. Its objects stand for the
    day's first events of five kinds."""
    q_rels, _ = w.row_example(spark)
    q_objects = w.typed_objects(spark, {1: w.ROW_EVENTS})
    return w.score_pictures(q_objects, q_rels, pictures.sessions(spark, d), SCORINGS).select("scoring", "pic_id", "score")


@query
def star_scores(spark, d):
    """Customers' orders, taken from left to right, against star queries of three sizes: some objects, then the hub, then
    others. Customers whose hub overlaps them satisfy what the star implies, or a part of it."""
    sizes = spark.createDataFrame([(i, *s) for i, s in enumerate(w.STARS, 1)], "query_id int, n int, m int")
    scored = w.score_pictures(*w.star_queries(spark), w.placed(pictures.accounts(spark, d)), ("essential_equal", "essential_tiered"))
    return scored.join(F.broadcast(sizes), "query_id").select("n", "m", "scoring", "pic_id", F.round("score", 6).alias("score"))


# ---------------------------------------------------------------- retrieval


@query
def postings_table(spark, d):
    return w.basket_retrieval(spark, d).postings


@query
def postings_pruned(spark, d):
    """The index as stored, read back by the lists that the queries ask for."""
    r = w.basket_retrieval(spark, d)
    path = io.scratch_path(spark, "postings")
    io.write_postings(r.postings, path)
    return io.read_postings(spark, path, r.prepared.entailed).select(*r.postings.columns)


@query
def posting_lookup(spark, d):
    r = w.basket_retrieval(spark, d)
    return r.found().join(r.prepared.entailed.select("query_id", "rel_ord", "a", "kind", "b"), ["query_id", "rel_ord"]).select("query_id", "pic_id", "a", "kind", "b", "q_essential", "p_essential")


@query
def satisfied_counts(spark, d):
    r = w.basket_retrieval(spark, d)
    sets = satisfied_sets(r.found(), r.prepared.words)
    size = sum((F.bit_count(f"s{i}") for i in range(1, r.prepared.words)), F.bit_count("s0"))
    return sets.select("query_id", "pic_id", size.cast("int").alias("n_satisfied"))


@query
def distinct_satisfied(spark, d):
    r = w.basket_retrieval(spark, d)
    sets = satisfied_sets(r.found(), r.prepared.words)
    return sets.groupBy("query_id").agg(F.countDistinct(*[f"s{i}" for i in range(r.prepared.words)]).alias("n_distinct_sat"))


def _exact(memo: bool, top_u: int = 50):
    def run(spark, d):
        r = w.basket_retrieval(spark, d)
        return ranking.rank_exact(r.prepared, r.assignment, r.postings, top_u, memo)

    return run


QUERIES["rank_exact_memo"], QUERIES["rank_exact_plain"] = _exact(True), _exact(False)


@query
def rank_exact_candidates(spark, d):
    r = w.basket_retrieval(spark, d)
    return ranking.rank_candidates(r.prepared, r.q_objects, r.objects, r.postings, matching.attr_idf(r.objects), w.SCALES, 50)


@query
def rank_scan(spark, d):
    r = w.basket_retrieval(spark, d)
    return ranking.rank_scan(r.prepared, r.assignment, r.objects, r.rels, 50)


@query
def rank_exact_all_kinds(spark, d):
    r = w.basket_retrieval(spark, d, kinds=kernel.KINDS)
    return ranking.rank_exact(r.prepared, r.assignment, r.postings, 50)


@query
def rank_account(spark, d):
    r = w.account_retrieval(spark, d)
    return ranking.rank_exact(r.prepared, r.assignment, r.postings, 50)


def _counted(spark, d):
    r = w.basket_retrieval(spark, d)
    return ranking.counters(r.found(), r.stats)


@query
def estimate_counters(spark, d):
    return _counted(spark, d).select("query_id", "pic_id", "n_pic", "n_qry", "n_rest", "m_all", "m_ess")


@query
def estimate_loop(spark, d):
    return ranking.estimate(_counted(spark, d), 0.1, loop=True).select("query_id", "pic_id", F.round("est_size", 4).alias("est_size"))


@query
def estimate_closed_form(spark, d):
    return ranking.estimate(_counted(spark, d), 0.1).select("query_id", "pic_id", F.round("est_size", 4).alias("est_size"))


@query
def rank_estimated_c3(spark, d):
    r = w.basket_retrieval(spark, d)
    return ranking.rank_estimated(r.prepared, r.assignment, r.postings, r.stats, 10, 3)


@query
def rank_total(spark, d):
    return ranking.top(total_similarity(spark, d), 50)


# ---------------------------------------------------------------- measures


@query
def capture_depth(spark, d):
    return measures.capture_depth(*w.exact_and_estimate(w.synthetic_retrieval(spark, d)))


@query
def synthetic_relations(spark, d):
    return w.simulated(spark, d)[1]


def _depths(ties: str, scoring: str = "essential_equal"):
    def run(spark, d):
        return measures.capture_depth(*w.exact_and_estimate(w.synthetic_retrieval(spark, d, scoring)), ties=ties)

    return run


QUERIES["capture_depth_optimistic"], QUERIES["capture_depth_pessimistic"] = _depths("optimistic"), _depths("pessimistic")
QUERIES["capture_depth_tiered"] = _depths("optimistic", "essential_tiered")  # the weights' effect on the estimates


def _over_fetch(ties: str) -> None:
    QUERIES[f"over_fetch_{ties}"] = lambda spark, d: measures.over_fetch_needed({ties: _depths(ties)(spark, d)})


for _ties in ranking.TIES:
    _over_fetch(_ties)


@query
def method_costs(spark, d):
    """The work of the three index methods as queries state more relationships (the query's number)."""
    r = w.synthetic_retrieval(spark, d, queries=w.growing_queries())
    found = stored(r.found(), "found")
    return measures.method_costs(measures.work_counters(found, satisfied_sets(found, r.prepared.words), r.prepared.entailed), 10, 3)


@query
def capture_depth_pivot(spark, d):
    return measures.depth_table(measures.capture_depth(*w.exact_and_estimate(w.synthetic_retrieval(spark, d))), range(1, 11))


@query
def capture_depth_basket(spark, d):
    return measures.capture_depth(*w.exact_and_estimate(w.basket_retrieval(spark, d)))


@query
def capture_depth_account(spark, d):
    return measures.capture_depth(*w.exact_and_estimate(w.account_retrieval(spark, d)))


@query
def recall_c_sweep(spark, d):
    return measures.recall_at(*w.exact_and_estimate(w.synthetic_retrieval(spark, d)), (10, 20, 30, 40, 50), (1.0, 1.5, 2.0, 3.0, 5.0))


@query
def alpha_sweep(spark, d):
    r = w.synthetic_retrieval(spark, d)
    found = stored(r.found(), "found")
    counted, exact = ranking.counters(found, r.stats), ranking.score_exact(found, r.prepared)
    out = None
    for alpha in (0.0, 0.05, 0.1, 0.2, 0.5):
        own = measures.recall_at(exact, ranking.estimate(counted, alpha), (10, 30, 50), (3.0,)).withColumn("alpha", F.lit(alpha))
        out = own if out is None else out.unionByName(own)
    return out


@query
def estimate_error(spark, d):
    return measures.estimate_error(*w.exact_and_estimate(w.synthetic_retrieval(spark, d)))


@query
def work_counters(spark, d):
    r = w.basket_retrieval(spark, d)
    found = r.found()
    return measures.work_counters(found, satisfied_sets(found, r.prepared.words), r.prepared.entailed)


@query
def monotonicity_check(spark, d):
    """Three scorings over the distinct sets that customers' orders, taken from left to right, satisfy of a star;
    `monotonicity_pictures` has the simulated queries and the baskets."""
    scorings = ("essential_equal", "essential_tiered", "all_satisfied")
    _, scored = w.score_sets_by(*w.star_queries(spark, [(3, 3)]), w.placed(pictures.accounts(spark, d)), scorings)
    counted = measures.violations_by(scored, scorings)
    each = F.array(*[F.struct(F.lit(c).alias("scoring"), F.col(c).alias("n_violations")) for c in scorings])
    return counted.select("n_pairs", F.inline(each)).select("scoring", "n_pairs", "n_violations")


@query
def monotonicity_pictures(spark, d):
    """(input, scoring, query_id, n_pairs, n_violations): every scoring over the distinct satisfied sets of the simulated
    queries, of the baskets and of a star. Tiered scores are compared tier by tier, as their weights get very small."""
    star_rels, facts = w.star(spark, 3, 3)
    inputs = [("star", w.one_type_per_object(star_rels), star_rels, w.LITERAL_KINDS, lambda p: postings.lookup(p.entailed, *w.pictures_of_facts(star_rels, facts)))]
    for name, make in (("simulated", w.synthetic_retrieval), ("baskets", w.basket_retrieval)):
        r = make(spark, d)
        inputs.append((name, r.q_objects, r.q_rels, w.RANKED_KINDS, lambda _, r=r: r.found()))
    out = None
    for name, q_objects, q_rels, kinds, found in inputs:
        scored = None
        for scoring in SCORINGS:
            prepared = prepare_query(q_objects, q_rels, scoring, kinds=kinds)
            if scored is None:  # the sets are the same for all scorings
                scored = stored(satisfied_sets(found(prepared), prepared.words).drop("pic_id").distinct(), "sets")
            if scoring == "essential_tiered":
                scored = exact_key(scored, prepared).withColumnRenamed("counts", scoring)
            else:
                scored = score_sets(scored, prepared).withColumnRenamed("score", scoring)
        counted = measures.violations_by(scored, SCORINGS)
        own = counted.select(F.lit(name).alias("input"), "query_id", "n_pairs", F.inline(F.array(*[F.struct(F.lit(c).alias("scoring"), F.col(c).alias("n_violations")) for c in SCORINGS])))
        own = stored(own.select("input", "scoring", "query_id", "n_pairs", "n_violations"), "monotonicity")  # a few rows; one plan of all inputs would burden the driver
        out = own if out is None else out.unionByName(own)
    return out


@query
def entries_saved(spark, d):
    r = w.basket_retrieval(spark, d)
    return applications.entries_saved(r.prepared, r.postings)


@query
def query_profile(spark, d):
    r = w.synthetic_retrieval(spark, d)
    return measures.query_profile(r.prepared.entailed, r.q_objects)


# ---------------------------------------------------------------- applications


def _matched(use_essential: bool):
    def run(spark, d):
        r = w.basket_retrieval(spark, d)
        return applications.exact_match(r.prepared, r.assignment, r.postings, use_essential)

    return run


QUERIES["exact_match_full"], QUERIES["exact_match_essential"] = _matched(False), _matched(True)


def _exact_matches(r):
    return applications.exact_matches(r.q_objects, r.q_rels, r.objects, r.rels, cats=("linestatus",))


@query
def exact_match_predicate(spark, d):
    """Pictures with a total matching on types, one attribute and all relationships, for queries of three objects."""
    return _exact_matches(w.basket_retrieval(spark, d, max_objects=3))


@query
def soundness_check(spark, d):
    """Matched objects plus satisfied relationships under the one maximal matching: how many pictures that are no exact
    match score as high as one that is."""
    r = w.basket_retrieval(spark, d, "all_satisfied", max_objects=3)
    objects = r.assignment.groupBy("query_id", "pic_id").agg(F.count("*").cast("double").alias("object_score"))
    none = spark.createDataFrame([], "query_id int, pic_id long, nonspatial_score double")
    scored = ranking.total_similarity(objects, none, ranking.score_exact(r.found(), r.prepared))
    return measures.soundness(scored, _exact_matches(r))


# ---------------------------------------------------------------- functions for SQL


@query
def estimate_udf(spark, d):
    from ..functions.udf import estimate_steps

    c = _counted(spark, d)
    return c.select("query_id", "pic_id", F.round(F.round(estimate_steps(0.1)("n_pic", "n_qry", "n_rest", "m_all", "m_ess"), 6), 4).alias("est_size"))


@query
def sql_functions(spark, d):
    from ..functions import udf

    udf.register(spark)
    sets = stated_days(spark, d).groupBy("owner_id").agg(F.collect_list(F.struct("a", "kind", "b")).alias("rels"))
    return sets.select("owner_id", F.expr("size(entailed_of(rels))").alias("n_entailed"), F.expr("size(essential_of(entailed_of(rels)))").alias("n_essential"))


@query
def dom_tags_udtf(spark, d):
    from ..functions import udf

    udf.register(spark)
    pictures.load(spark, d, "pages").createOrReplaceTempView("picrank_pages")
    return spark.sql("SELECT p.page_id, t.tag, t.first, t.last, t.depth FROM picrank_pages p, LATERAL tag_intervals(p.html) t")
