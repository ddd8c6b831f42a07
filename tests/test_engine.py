"""The completion engine: worked examples, proofs as properties, edge cases, plans."""

import datetime
import math
import pathlib
import random

import pytest
from pyspark.sql import functions as F

from joinery.model import Repository, check, flatten
from joinery.operators import baselines, importance, inheritance, interaction, lists, measures, scoring, topk
from joinery.plans import queries, sqlapi, workloads
from joinery.plans.index import build, index
from joinery.sources import formats, tables
from joinery.streaming import live

INTERFACES = {1: ["longitude", "latitude", "zoom"], 3: ["lat", "lon", "label"], 6: ["x"]}
INTERFACES[2] = [*INTERFACES[1], "view"]
INTERFACES[4] = [*INTERFACES[3], "clip", "autoplay"]
MEMBERS = {11: [1, 3], 12: [1, 4], 14: [2, 4, 6]}


def repo_of(spark, interfaces, members):
    items = spark.createDataFrame([(c, "in", "r", a) for c, names in interfaces.items() for a in names], "component_id long, direction string, relation string, attribute string")
    components = spark.createDataFrame([(c, f"c{c}", 0, 1, None) for c in interfaces], "component_id long, name string, category long, level int, parent_id long")
    rows = [(g, m, k + 1) for g, ms in members.items() for k, m in enumerate(ms)]
    connectors = spark.createDataFrame([(g, len(ms), 1.0, k) for k, (g, ms) in enumerate(sorted(members.items()))], "connector_id long, n_members int, rating double, ordinal long")
    return Repository(components, items, connectors, spark.createDataFrame(rows, "connector_id long, component_id long, position int"))


def picked(spark, *ids, session=0):
    return spark.createDataFrame([(session, m) for m in ids], "session_id long, component_id long")


@pytest.fixture(scope="module")
def example(spark):
    return build(repo_of(spark, INTERFACES, MEMBERS), flat_importance=True)


@pytest.fixture(scope="module")
def small(spark, sf):
    return index(spark, sf)


def test_penalties_of_the_example(example):
    got = {(r.special_id, r.general_id): r.penalty for r in example.closure.where("special_id <> general_id").collect()}
    assert got.keys() == {(2, 1), (4, 3)} and got[2, 1] == pytest.approx(0.25) and got[4, 3] == pytest.approx(0.4)


def test_connectors_of_the_example(example):
    pairs = {tuple(r) for r in inheritance.connectors(example.repo.members, example.closure, include_self=False).collect()}
    assert pairs == {(12, 11), (14, 12), (14, 11)}
    direct = {tuple(r) for r in inheritance.direct(inheritance.connectors(example.repo.members, example.closure)).collect()}
    assert direct == {(12, 11), (14, 12)}


def test_ranking_of_the_example(spark, example):
    got = [(r.connector_id, round(r.distance, 6)) for r in baselines.exhaustive(picked(spark, 2, 4), example.inlined, 5).orderBy("rank").collect()]
    assert got == [(12, 0.25), (11, 0.471699), (14, 1.0)]
    given = example.inlined.withColumn("p0", F.when(F.col("connector_id") == 11, 0.0).when(F.col("connector_id") == 12, 0.5).otherwise(1.0))
    got = [(r.connector_id, round(r.distance, 6)) for r in baselines.exhaustive(picked(spark, 2, 4), given, 2).orderBy("rank").collect()]
    assert got == [(11, 0.471699), (12, 0.559017)]


@pytest.mark.parametrize(("policy", "round_", "cost"), [("scores", 2, 6), ("strict", 3, 9)])
def test_halting_of_the_example(spark, example, policy, round_, cost):
    sel = picked(spark, 2, 4)
    scored = scoring.score(scoring.points(sel, example.inlined))
    halts = topk.halting(scored, topk.cutoffs(sel, example.inlined, example.importance_list, 10), 1, policy)
    assert halts.first().halt_round == round_
    assert measures.cost(measures.depths(sel, example.inlined, example.importance_list, halts)).first().cost == cost
    answers, runs = topk.refined(sel, example.inlined, example.importance_list, example.definitions, example.closure, 1, tie_policy=policy)
    assert [r.connector_id for r in answers.collect()] == [12] and runs.first().halt_round == round_


def test_replay_of_the_example():
    members = {g: set(m) for g, m in MEMBERS.items()}
    ls = {2: [(14, 0.0), (11, 0.25), (12, 0.25)], 4: [(12, 0.0), (14, 0.0), (11, 0.4)]}
    d2 = {11: 0.0625 + 0.16, 12: 0.0625, 14: 1.0}
    zero = [(11, 0.0), (12, 0.0), (14, 0.0)]
    assert members[14] == {2, 4, 6}
    assert topk.replay(ls, zero, d2.get, [2, 4], 1)["accesses"] == 5
    run = topk.replay(ls, zero, d2.get, [2, 4], 1, granularity="round")
    assert run["accesses"] == 6 and run["answer"][0][0] == 12 and run["accesses"] / max(run["depths"].values()) == 3


def test_importance_of_two_blocks(spark):
    r = repo_of(spark, {1: ["p"], 2: ["p", "q"]}, {7: [1, 2]})
    parents = spark.createDataFrame([(2, 1)], "child_id long, parent_id long")
    imp = importance.fixpoint(r, parents, importance.base_uniform(r), universal="none")
    got = {(x.kind, x.id): x.imp for x in imp.collect()}
    assert got["component", 1] == pytest.approx(0.4) and got["component", 2] == pytest.approx(0.6) and got["connector", 7] == pytest.approx(1.0)


def test_mass_and_contraction(small):
    rows = importance.trace(small.repo, small.parents, small.base, iterations=6, connector_parents=small.connector_parents).orderBy("iteration").collect()
    for r in rows:
        assert r.component_mass == pytest.approx(1, abs=1e-9) and r.connector_mass == pytest.approx(1, abs=1e-9)
        assert r.iteration == 0 or r.l1 <= 4 * (2 / 3) ** r.iteration


def test_doubled_priors_change_nothing(small):
    doubled = importance.base_given(small.base.select("kind", "id", (2 * F.col("base")).alias("value")))
    a = {(r.kind, r.id): r.imp for r in importance.fixpoint(small.repo, small.parents, doubled, iterations=2).collect()}
    b = {(r.kind, r.id): r.imp for r in importance.fixpoint(small.repo, small.parents, small.base, iterations=2).collect()}
    assert all(a[k] == pytest.approx(b[k], abs=1e-12) for k in b)


def test_closures_agree(small):
    tree = {tuple(r) for r in inheritance.from_parents(small.repo.components.where("parent_id IS NOT NULL").select(F.col("component_id").alias("child_id"), "parent_id"), small.repo.components).collect()}
    assert tree == {tuple(r) for r in small.closure.select("special_id", "general_id", "hops").collect()}


def test_assumptions(spark, small):
    assert all(r.violations == 0 for r in check(small.repo, small.base).collect())
    bad = repo_of(spark, {1: ["a"], 2: []}, {5: [1], 6: []})
    got = {r.assumption: r.violations for r in check(bad, weights=(1, 1, 1)).collect()}
    assert got["connector_without_member"] == 1 and got["component_without_interface"] == 1 and got["weights_not_one"] == 1


def test_empty_interface_is_rejected(spark):
    kind = "component_id long, interface array<struct<direction: string, relation: string, attribute: string>>"
    ok = inheritance.extract(spark.createDataFrame([(1, [("in", "r", "a"), ("in", "r", "a"), ("out", "s", None)])], kind))
    assert ok.count() == 2
    with pytest.raises(Exception, match="empty interface"):
        inheritance.extract(spark.createDataFrame([(1, [])], kind)).collect()


def test_equal_interfaces_and_own_membership(spark):
    r = repo_of(spark, {1: ["a"], 2: ["a"], 3: ["a", "b"]}, {9: [1, 2], 10: [2, 3]})
    ix = build(r, flat_importance=True)
    got = {(x.component_id, x.connector_id): (x.penalty, x.stand_in) for x in ix.lists.collect()}
    assert got[2, 9] == (0.0, 2) and got[1, 9] == (0.0, 1) and got[3, 10] == (0.0, 3) and got[3, 9][1] == 1
    assert {tuple(p) for p in ix.parents.collect()} == {(3, 1)}


def test_tied_stand_ins_decide_foreign_members(spark):
    r = repo_of(spark, {1: ["p"], 2: ["q"], 11: ["p", "q"], 12: ["q", "s"]}, {5: [1, 2]})
    ix = build(r, flat_importance=True)
    pts = scoring.points(picked(spark, 11, 12), ix.inlined).first()
    assert pts.n_foreign == 0
    with pytest.raises(ValueError):
        lists.stand_ins(r.members, ix.closure, "random")


def test_edges_of_requests(spark, example):
    got = baselines.exhaustive(picked(spark, 2, 2, 4, 999), example.inlined, 50).collect()
    assert len(got) == 3 and max(r.rank for r in got) == 3
    answers, _ = topk.refined(picked(spark, 2), example.inlined, example.importance_list, example.definitions, example.closure, 50)
    assert answers.count() == 3
    assert topk.refined(picked(spark, 999), example.inlined, example.importance_list, example.definitions, example.closure, 5)[0].count() == 0


@pytest.mark.parametrize("k", [1, 3, 10])
@pytest.mark.parametrize("n", [1, 5, 10])
def test_refined_is_exhaustive(spark, small, k, n):
    sel = workloads.uniform(spark, 200, 12, n)
    answers, runs = topk.refined(sel, small.inlined, small.importance_list, small.definitions, small.closure, k)
    want = {(r.session_id, r.rank): (r.connector_id, r.distance) for r in baselines.exhaustive(sel, small.inlined, k).collect()}
    assert {(r.session_id, r.rank): (r.connector_id, r.distance) for r in answers.collect()} == want
    assert all(r.n_better == 0 for r in topk.certificate(answers, runs, scoring.score(scoring.points(sel, small.inlined))).collect())



def test_refined_beyond_named_picks(spark, small, monkeypatch):
    """Requests of more picks than are named in the plan go by the shared folder and give the same."""
    args = (workloads.uniform(spark, 200, 8, 4), small.inlined, small.importance_list, small.definitions, small.closure, 5)
    want = [sorted(map(tuple, x.collect())) for x in topk.refined(*args, first_block=7)]
    monkeypatch.setattr(topk, "NAMED", 3)
    assert [sorted(map(tuple, x.collect())) for x in topk.refined(*args, first_block=7)] == want and len(want[0]) == 40


def test_small_prefixes_give_the_same(spark, small):
    sel = workloads.uniform(spark, 200, 8, 4)
    args = (sel, small.inlined, small.importance_list, small.definitions, small.closure, 3)
    a, b = topk.refined(*args), topk.refined(*args, first_block=7)
    assert {tuple(r) for r in a[0].collect()} == {tuple(r) for r in b[0].collect()}
    assert {(r.session_id, r.halt_round) for r in a[1].collect()} == {(r.session_id, r.halt_round) for r in b[1].collect()}


def test_cost_stays_within_the_bound(spark, small):
    sel = workloads.uniform(spark, 200, 30, 5)
    scored = scoring.score(scoring.points(sel, small.inlined))
    halts = topk.halting(scored, topk.cutoffs(sel, small.inlined, small.importance_list, 1000), 3)
    for r in measures.ratio(measures.depths(sel, small.inlined, small.importance_list, halts)).collect():
        assert 1 <= r.ratio <= r.bound == 6


def test_set_wise_halt_equals_the_replay(spark, small):
    sel = workloads.uniform(spark, 200, 10, 6)
    scored = scoring.score(scoring.points(sel, small.inlined))
    halts = {r.session_id: r for r in topk.halting(scored, topk.cutoffs(sel, small.inlined, small.importance_list, 1000), 3, "scores").collect()}
    zero = [(r.connector_id, r.p0) for r in small.importance_list.orderBy("rank0").collect()]
    rows = scoring.candidates(sel, small.inlined).orderBy("component_id", "rank").collect()
    for s in range(10):
        ls = {}
        for r in rows:
            if r.session_id == s:
                ls.setdefault(r.component_id, []).append((r.connector_id, r.penalty))
        d2 = {r.connector_id: r.distance**2 for r in scored.where(F.col("session_id") == s).collect()}
        run = topk.replay(ls, zero, d2.get, sorted(ls), 3, granularity="round")
        if max(run["depths"].values()) < halts[s].cap:
            assert max(run["depths"].values()) == halts[s].halt_round
        assert [round(d, 6) for _, d in run["answer"]] == [round(math.sqrt(x), 6) for x in sorted(d2.values())[:3]]


def random_instance(r):
    components, n = list(range(1, 9)), r.randint(1, 3)
    members = {g: set(r.sample(components, r.randint(1, 4))) for g in range(100, 100 + r.randint(3, 9))}
    p0 = {g: round(r.random(), 2) for g in members}
    selected = r.sample(components, n)
    ls = {m: sorted(((g, 0.0) for g in members if m in members[g]), key=lambda x: (x[1], x[0])) for m in components}

    def points(g):
        hit = [m for m in selected if m in members[g]]
        return p0[g] ** 2 + n - len(hit) + len(members[g] - set(selected)) if hit else None

    return ls, sorted(p0.items(), key=lambda x: (x[1], x[0])), points, selected


def test_replay_options_on_random_instances():
    r, wrong = random.Random(8), 0
    for _ in range(300):
        ls, zero, points, selected = random_instance(r)
        k = r.randint(1, 3)
        every = [points(g) for g, _ in zero]
        want = [round(math.sqrt(d), 9) for d in sorted(d for d in every if d is not None)[:k]]
        for options in ({}, {"granularity": "round"}, {"order": "greedy"}, {"tie_policy": "strict"}, {"all_lists": True}):
            run = topk.replay(ls, zero, points, selected, k, **options)
            assert [round(d, 9) for _, d in run["answer"]] == want
        bad = topk.replay(ls, zero, points, selected, k, init="as_printed")["answer"]
        wrong += [round(d, 9) for _, d in bad] != want
    assert wrong > 50


def test_constructed_instances():
    x = workloads.adversarial("foreign_bound")
    args = (x["lists"], x["zero"], x["points"], x["selected"], 1)
    assert topk.replay(*args, all_lists=True, bound="as_printed")["answer"][0] == (100, pytest.approx(math.sqrt(2)))
    safe, refined = topk.replay(*args, all_lists=True), topk.replay(*args)
    assert safe["answer"][0] == refined["answer"][0] == (200, pytest.approx(1.0))
    assert safe["accesses"] > refined["accesses"]
    for kind in ("foreign_bound", "late_answer", "perfect_after"):
        x = workloads.adversarial(kind)
        best = baselines.optimal_cost(x["lists"], x["zero"], x["points"], x["selected"], 1)
        run = topk.replay(x["lists"], x["zero"], x["points"], x["selected"], 1, granularity="round")
        assert best <= run["accesses"] <= 3 * max(run["depths"].values())


def test_traces_beyond_the_first_prefix(spark, small):
    """A session reads on past a short prefix of the importance list, to its halt or the list's end."""
    total = small.importance_list.count()
    sel = workloads.uniform(spark, 200, 12, 2)
    scored = scoring.score(scoring.points(sel, small.inlined))
    for options in ({}, {"granularity": "round"}, {"order": "greedy"}):
        got, want = ({tuple(r) for r in topk.replay_sessions(sel, small.inlined, small.importance_list, scored, 3, limit0, **options).collect()} for limit0 in (5, total))
        depth = {s: max(r[3] for r in want if r[0] == s and r[2] == 0) for s in range(12)}
        assert got == want and max(depth.values()) > 10


def test_traces_over_sets_equal_single_accesses(spark, small):
    """The same accesses, halts and cut-offs as entry by entry, of sessions that halt early, late and never; none has a task of its own."""
    halted = set()
    for n, k in ((1, 1), (2, 3), (5, 1), (3, 500)):
        sel = workloads.uniform(spark, 200, 40, n).unionByName(spark.createDataFrame([(99, 10**9)], "session_id long, component_id long"))
        scored = scoring.score(scoring.points(sel, small.inlined))
        df = topk.replay_sessions(sel, small.inlined, small.importance_list, scored, k)
        assert "FlatMapGroupsInPandas" not in df._jdf.queryExecution().toString()
        got, want = ({tuple(r)[:2]: tuple(r)[2:] for r in x.collect()} for x in (df, topk.replay_sessions(sel, small.inlined, small.importance_list, scored, k, granularity="access")))
        assert df.count() == len(got) and got.keys() == want.keys() and len({s for s, _ in got}) == 41
        assert all(got[x][:4] == want[x][:4] and abs(got[x][4] - want[x][4]) < 1e-12 for x in want)
        total = small.importance_list.count()
        ends = {s: max(v[1] for (q, _), v in want.items() if q == s and v[0] == 0) for s in {s for s, _ in want}}
        halted |= {"never" if e == total else "early" if e < 40 else "late" for e in ends.values()}
    assert halted == {"never", "early", "late"}


def test_access_trace_has_every_session(spark, sf):
    rows = queries.QUERIES["access_trace"](spark, sf).groupBy("session_id").agg(F.count("*").alias("n"), F.max("step").alias("last")).collect()
    assert {r.session_id for r in rows} == set(range(50)) and all(r.n == r.last for r in rows)


def test_weights_grid_has_every_node(spark, sf, small):
    n = small.repo.components.count() + small.repo.connectors.count()
    for k in range(len(queries.SETTINGS)):
        assert queries.QUERIES[f"importance_grid_{k}_all"](spark, sf).select("kind", "id").distinct().count() == n


def test_seeded_lists_cover_the_whole_lattice(spark, sf):
    """The same lists and penalties as by brute force over the pins of all levels, parts among them."""
    repo = tables.map_b(spark, sf)
    pins, members = {}, {}
    for r in repo.items.collect():
        pins.setdefault(r.component_id, set()).add(r.attribute)
    for r in repo.members.collect():
        members.setdefault(r.component_id, []).append(r.connector_id)
    want = {}
    for c, own in pins.items():
        for g in members:
            if pins[g] <= own:
                for x in members[g]:
                    want[c, x] = min(want.get((c, x), 1.0), 1 - len(pins[g]) / len(own))
    got = queries.QUERIES["penalty_lists_seeded"](spark, sf).collect()
    assert {(r.component_id, r.connector_id): round(r.penalty, 9) for r in got} == {k: round(v, 9) for k, v in want.items()} and len(got) == len(want)
    assert max(len(pins[r.component_id]) for r in got) == 4


def test_streamed_lists_equal_grouped_ones(spark, sf, monkeypatch):
    """Both ties, with hot components in many blocks; the query neither deals nor groups the rows of its lists."""
    monkeypatch.setattr(lists, "BLOCK", 7)
    r = tables.map_b(spark, sf)
    closure = inheritance.interface_gap(inheritance.syntactic(r.items), r.items)
    for tie in ("min_id", "seeded"):
        got, want = (sorted(map(tuple, f(r.members, closure, tie, 7).collect())) for f in (lists.stand_ins_streamed, lists.stand_ins))
        assert got == want and len(got) > 1000
    plan = queries.QUERIES["penalty_lists_seeded"](spark, sf)._jdf.queryExecution().optimizedPlan().toString()
    assert "Aggregate" not in plan.split("Join Inner")[0] and "Repartition" not in plan.split("Join Inner")[0]


def test_shared_items_give_the_same_inheritance(spark, sf):
    """With special components that bring their items along, and of a few of them only."""
    items = tables.map_b(spark, sf).items
    want = set(map(tuple, inheritance.syntactic(items).collect()))
    few = items.select("component_id").where("component_id % 7 = 0")
    assert set(map(tuple, inheritance.syntactic(items, shared=True).collect())) == want
    assert set(map(tuple, inheritance.syntactic(items, shared=True, special=few).collect())) == {p for p in want if p[0] % 7 == 0}


def test_unlisted_answers_equal_those_from_lists(spark, sf):
    """On both lattices, with more equal connectors than are asked for; the query answers from the whole one, parts among its picks."""
    for coarse in (True, False):
        r = tables.map_b(spark, sf, coarse=coarse)
        closure = inheritance.interface_gap(inheritance.syntactic(r.items), r.items)
        n = r.components.count()
        picked = workloads.uniform(spark, n, 50, 3).withColumn("component_id", F.col("component_id") + 1)
        whole = r.members.groupBy("connector_id").agg(F.collect_set("component_id").alias("members"), F.lit(0.0).alias("p0"), F.lit(0).alias("rank0"))
        listed = lists.penalty(r.members, closure).join(whole, "connector_id")
        for k in (1, queries.K):
            want = set(map(tuple, baselines.exhaustive(picked, listed, k).collect()))
            assert set(map(tuple, baselines.unlisted(picked, r.members, closure, k).collect())) == want and len(want) > 40 * k
    assert set(map(tuple, queries.QUERIES["topk_facets"](spark, sf).collect())) == want
    assert picked.join(r.components, "component_id").where("level = 4").count() > 0


def test_monotone_only_over_all_axes(spark, small):
    scored = scoring.score(scoring.points(workloads.uniform(spark, 200, 6, 3), small.inlined))
    assert all(r.n == 0 for r in scoring.dominance(scored).collect())
    assert sum(r.n for r in scoring.dominance(scored, restricted=True).collect()) > 0


def test_growing_k_and_permuted_selection(spark, small):
    sel = workloads.uniform(spark, 200, 10, 5)
    five = {tuple(r) for r in baselines.exhaustive(sel, small.inlined, 5).collect()}
    six = {tuple(r) for r in baselines.exhaustive(sel.orderBy(F.desc("component_id")), small.inlined, 6).where("rank <= 5").collect()}
    assert five == six


def test_rank_correlation(spark):
    def ranking(ids):
        return spark.createDataFrame([(0, g, k + 1) for k, g in enumerate(ids)], "session_id long, connector_id long, rank int")

    ten = list(range(10))
    assert measures.spearman(ranking(ten), ranking(ten)).first().rho == 1
    assert measures.spearman(ranking(ten), ranking(ten[::-1])).first().rho == -1
    assert measures.spearman(ranking(ten), ranking([*ten[:7], 99, *ten[8:]])).first().rho == 0.918182
    assert measures.adoption(ranking(ten), spark.createDataFrame([(0, 4), (1, 3)], "session_id long, connector_id long"), [1, 5]).collect()[1].hit_share == 0.5


def test_list_lengths_follow_complexity(spark, sf):
    means = []
    for x, w in ((2, 1), (5, 1), (10, 2)):
        r = tables.map_a(spark, sf, complexity=x, width=w)
        closure = inheritance.interface_gap(inheritance.syntactic(r.items), r.items)
        means.append(lists.lengths(lists.stand_ins(r.members, closure)).agg(F.avg("length")).first()[0])
    assert [round(m, 1) for m in means] == [17.0, 27.8, 33.1]


def test_nested_members(spark):
    m = spark.createDataFrame([(1, 10), (2, 20), (3, 30)], "connector_id long, component_id long")
    n = spark.createDataFrame([(1, 2), (2, 3), (3, 1)], "connector_id long, imported_id long")
    assert {tuple(r) for r in flatten(m, n).collect()} == {(g, c) for g in (1, 2, 3) for c in (10, 20, 30)}


def test_injective_mapping(spark):
    closure = spark.createDataFrame([(5, 1), (5, 2), (6, 1), (5, 5), (6, 6), (1, 1), (2, 2)], "special_id long, general_id long")
    m = spark.createDataFrame([(100, 1), (100, 2), (101, 5), (102, 5), (102, 6)], "connector_id long, component_id long")
    loose = {tuple(r) for r in inheritance.connectors(m, closure, include_self=False).collect()}
    tight = {tuple(r) for r in inheritance.connectors(m, closure, injective=True, include_self=False).collect()}
    assert (101, 100) in loose and (101, 100) not in tight and (102, 100) in tight


def test_previews_of_the_example(spark, example):
    sel, answers = picked(spark, 2, 4), baselines.exhaustive(picked(spark, 2, 4), example.inlined, 3)
    assert {(r.connector_id, r.attribute) for r in interaction.uncovered(answers, sel, example.inlined, example.repo.items).collect()} == {(12, "view"), (11, "view"), (11, "clip"), (11, "autoplay")}
    assert {tuple(r) for r in interaction.introduced(answers, sel, example.inlined, example.repo.members).collect()} == {(0, 14, 6)}
    assert interaction.missing(answers, sel, example.inlined).count() == 0
    grown = interaction.adopt(sel, answers.where("rank = 1"), example.repo.members)
    assert {r.component_id for r in grown.collect()} == {1, 2, 4}


def test_sql_facade(spark, small):
    sqlapi.register(spark, small)
    sel = workloads.uniform(spark, 200, 5, 3)
    assert {tuple(r) for r in sqlapi.complete(spark, sel, 4).collect()} == {tuple(r) for r in baselines.exhaustive(sel, small.inlined, 4).collect()}
    got = spark.sql("SELECT * FROM access_trace(map(2, array(struct(14, 0.0D), struct(12, 0.25D))), array(struct(14, 0.0D), struct(12, 0.1D)), map(14, 1.0D, 12, 0.0725D), 1)").collect()
    assert got[0].list_id == 0 and got[-1].step == len(got)


def test_formats(spark, small, tmp_path):
    xml = "<component><component_id>7</component_id><name>n</name><relation _x='1' direction='in' name='r'><attribute>a</attribute><attribute>b</attribute></relation></component>"
    items = inheritance.extract(formats.from_xml(spark.createDataFrame([(xml,)], "xml string")))
    assert {tuple(r) for r in items.collect()} == {(7, "in", "r", "a"), (7, "in", "r", "b")}
    assert {tuple(r) for r in formats.from_json(formats.to_json(items)).collect()} == {tuple(r) for r in items.collect()}
    for kind in ("parquet", "orc", "json", "csv"):
        formats.write(items, str(tmp_path / kind), kind)
        assert formats.read(spark, str(tmp_path / kind), kind, items.schema.simpleString()[7:-1].replace(":", " ")).count() == 2
    spark.dataSource.register(formats.MembersSource)
    m = spark.read.format("joinery_members").option("connectors", 50).option("components", 20).load()
    assert m.select("connector_id").distinct().count() == 50 and m.count() == m.dropDuplicates(["connector_id", "component_id"]).count()
    lists.write(small.inlined, str(tmp_path / "index"), 4)
    got = lists.prefix(spark.read.parquet(str(tmp_path / "index")), picked(spark, 3, 4), 5)
    assert {(r.component_id, r.rank) for r in got.collect()} == {(c, k) for c in (3, 4) for k in range(1, 6)}


def test_streams(spark, sf, tmp_path):
    raw = spark.read.parquet(f"{sf}/events.parquet")
    first = raw.orderBy("ts").limit(10)
    raw.coalesce(1).write.parquet(str(tmp_path / "in"))
    first.coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    stream = live.source(spark, str(tmp_path / "in"), raw.schema)
    got = live.drain(live.usage(stream, late="1 hour"), "t_usage", "append")
    assert live.drain(live.once(stream, "1 hour"), "t_once", "append").count() == raw.count()
    closed = {(r.window_start, r.event_type): r.n for r in got.collect()}
    batch = {(r.window_start, r.event_type): r.n for r in live.events(raw).groupBy(F.window("at", "1 day").alias("w"), "event_type").count().select(F.col("w.start").alias("window_start"), "event_type", F.col("count").alias("n")).collect()}
    assert closed and all(0 <= v - batch[k] <= 10 for k, v in closed.items())
    picks = live.picks(live.events(raw), 200)
    joined = live.adopted_within(picks, picks.select("session_id", "at"), 5)
    assert joined.count() >= picks.count()


def test_completions_of_sessions_over_several_files(spark, sf, tmp_path):
    raw = spark.read.parquet(f"{sf}/events.parquet")
    sel = live.picks(live.events(raw), 200).select("session_id", "component_id").distinct()
    raw.repartition(3, "event_id").write.parquet(str(tmp_path / "in"))
    assert len(list((tmp_path / "in").glob("*.parquet"))) == 3
    folder, seen = str(tmp_path / "out"), []

    def complete(batch):
        seen.append(batch.count())
        return batch.groupBy("session_id").agg(F.sort_array(F.collect_list("component_id")).alias("whole"))

    live.completions(live.picks(live.source(spark, str(tmp_path / "in"), raw.schema), 200), complete, folder, str(tmp_path / "state"))
    want = {r.session_id: r.whole for r in complete(sel).collect()}
    got = [(r.session_id, r.whole) for r in live.latest(spark, folder).collect()]
    assert len(seen) == 4 and len(got) == len(want) and dict(got) == want


def test_stream_completions_over_several_files(spark, sf, tmp_path):
    """The same answers, whether the events are one file or three."""
    for f in pathlib.Path(sf).glob("*.parquet"):
        if f.stem != "events":
            (tmp_path / f.name).symlink_to(f)
    spark.read.parquet(f"{sf}/events.parquet").repartition(3, "event_id").write.parquet(str(tmp_path / "events.parquet"))
    for name in ("stream_completions", "stream_completions_all"):
        one, three = ({tuple(r) for r in queries.QUERIES[name](spark, d).collect()} for d in (sf, str(tmp_path)))
        assert one == three and len(three) == len({r[:2] for r in three})
    assert {r[0] for r in three} == {r.user_id for r in spark.read.parquet(f"{sf}/events.parquet").select("user_id").collect()}


def test_as_of(spark):
    e = spark.createDataFrame([(1, 7, 5), (2, 7, 1), (3, 8, 9)], "event_id long, u long, t long")
    s = spark.createDataFrame([(7, 2, 1.5), (7, 5, 2.5), (7, 6, 3.5)], "u long, since long, v double")
    assert {r.event_id: r.v for r in interaction.as_of(e, s, "u", "t", "since", "v").collect()} == {1: 2.5, 2: None, 3: None}


def test_plans(spark, small):
    sel = workloads.uniform(spark, 200, 10, 5)
    plan = baselines.exhaustive(sel, small.inlined, 5)._jdf.queryExecution().executedPlan().toString()
    assert not any(x in plan for x in ("CartesianProduct", "BatchEvalPython", "MapInPandas", "NestedLoop"))
    link = importance.step(importance.edges(small.repo, small.parents), small.base, small.imp, (1 / 3, 1 / 3, 1 / 3), 0.0)
    assert "CartesianProduct" not in link._jdf.queryExecution().executedPlan().toString()


def test_generator_has_the_asked_shape(spark):
    r = tables.generated(spark, 400, complexity=10, depth=20)
    assert r.connectors.count() == 1400 and r.components.agg(F.max("level")).first()[0] <= 20
    assert r.members.groupBy("connector_id").count().agg(F.max("count")).first()[0] <= 10
    assert not r.members.join(r.components, "component_id", "left_anti").count()


def test_sessions_in_any_order_of_files(spark, tmp_path):
    """Files older than the watermark are counted, and a pause of the gap's whole length starts a session."""
    at = datetime.datetime(2024, 1, 10)
    hour, tick = datetime.timedelta(hours=1), datetime.timedelta(microseconds=1)
    files = [[(1, at, 1), (2, at + hour, 1), (3, at, 2), (4, at + hour - tick, 2)], [(5, at - 120 * hour, 1)], [(6, at - 240 * hour, 3)]]
    schema = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"
    for rows in files:
        spark.createDataFrame([(*r, "view", 1.0, "{}") for r in rows], schema).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    stream = live.source(spark, str(tmp_path / "in"), spark.read.parquet(str(tmp_path / "in")).schema)
    got = live.drain(live.sessions(stream), "t_sessions").select("user_id", F.col("session_start").cast("timestamp_ntz"), "n").collect()
    assert sorted(map(tuple, got)) == [(1, at - 120 * hour, 1), (1, at, 1), (1, at + hour, 1), (2, at, 2), (3, at - 240 * hour, 1)]


def test_recursive_closure_of_any_size(spark):
    """Neither rows nor levels beyond Spark's usual limits end the recursion; a circle does."""
    n, limit = 120, spark.conf.get("spark.sql.cteRecursionRowLimit")
    nodes = spark.range(n).select(F.col("id").alias("component_id"))
    chain = nodes.where("component_id > 0").select(F.col("component_id").alias("child_id"), (F.col("component_id") - 1).alias("parent_id"))
    try:
        spark.conf.set("spark.sql.cteRecursionRowLimit", "1000")
        got = {tuple(r) for r in inheritance.recursive(chain, nodes).collect()}
        assert got == {(s, g, s - g) for s in range(n) for g in range(s + 1)}
        with pytest.raises(Exception, match="RECURSION_LEVEL_LIMIT"):
            inheritance.recursive(spark.createDataFrame([(1, 2), (2, 1)], "child_id long, parent_id long"), nodes).collect()
    finally:
        spark.conf.set("spark.sql.cteRecursionRowLimit", limit)


def test_index_makes_only_what_is_asked_for(spark, monkeypatch):
    """Importance to a fixpoint needs neither lists nor the rounds of the index's own importance."""
    i = build(repo_of(spark, INTERFACES, MEMBERS))
    monkeypatch.setattr(queries, "ix", lambda spark, sf_dir: i)
    got = queries.QUERIES["importance_fixpoint"](spark, "").where("kind = 'connector'")
    assert {r.id for r in got.collect()} == set(MEMBERS)
    assert not {"imp", "importance_list", "lists", "inlined", "definitions", "lengths"} & vars(i).keys()
