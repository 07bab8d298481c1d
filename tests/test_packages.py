"""Methods against full evaluation, the worked example and what must be refused."""

import random
import time
from collections import Counter

import pytest

from packrank.functions.scoring import Scoring, ScoreAgg, check_score_agg
from packrank.model import Corpus, Query, local
from packrank.operators import index as ix
from packrank.operators.bounds import Index, Lists
from packrank.plans import measures
from packrank.plans.exact import exact_topk
from packrank.plans.loop import Options, joint_topk
from packrank.plans.merge import merge_lists
from packrank.plans.two_phase import random_access_topk, two_phase
from packrank.plans.workloads import choose
from packrank.sources import toy


@pytest.fixture(scope="module")
def index(spark):
    rng = random.Random(9)
    p = [(t, d, rng.randint(0, 30)) for t in ("a", "b", "c") for d in range(40) if rng.random() < 0.5]
    m = sorted({(t, rng.randrange(40), rng.randrange(8)) for t in ("x", "y") for _ in range(50)})
    a = sorted({(rng.randrange(9), rng.randrange(9)) for _ in range(25)})
    c = Corpus(("x", "y"), local(spark, p, "term string, doc_id long, impact long"), local(spark, m, "etype string, doc_id long, entity_id long"), local(spark, a, "e_1 long, e_2 long")).check()
    banded = ix.bands(c.postings).cache()
    c.postings = banded
    top, caps = ix.heavy(ix.cardinalities(banded, c.mentions), c.mentions, 0.2)
    return Index(c, banded, ix.band_stats(banded), caps, top)


Q = [Query(1, 3, {"x": ("a", "b"), "y": ("c",)}), Query(2, 2, {"x": ("c",), "y": ("c", "a")})]


def rows(df):
    return sorted(map(tuple, df.collect()))


def test_methods_agree(index):
    want = rows(exact_topk(index.corpus, Q))
    assert want and rows(joint_topk(index, Q).answers) == want
    assert rows(two_phase(index, Q).answers) == want
    assert rows(random_access_topk(index, Q)[0]) == want


def test_unproven_members_do_not_raise_the_floor(index):
    sc = Scoring.of(combine="sum", match="all")
    assert rows(joint_topk(index, Q, Options(scoring=sc)).answers) == rows(exact_topk(index.corpus, Q, sc))


def test_tight_bound_is_within_the_loose_one(index):
    lists = Lists(index, Q)
    for q in Q:
        for band in range(-1, 3):
            assert lists.tight(q, band, Scoring()) <= lists.loose(q, band, Scoring(), {})
        assert lists.tight(q, lists.last_band, Scoring()) == 0


def test_worked_example(spark):
    c = toy.corpus(spark)
    i = Index(c, c.postings, ix.band_stats(c.postings), toy.caps(spark))
    sc = Scoring.of(package="guarded")
    o = joint_topk(i, [toy.QUERY], Options(scoring=sc, frontier="last", terminal=False))
    assert rows(o.answers) == [(1, 1, 2, 1, 21)]
    assert [(t[9], t[8]) for t in o.trace] == [(51, 17), (39, 17), (21, 17), (9, 20), (0, 21)]


def test_refusals(spark, index):
    for name in ("avg", "min", "stddev"):
        with pytest.raises(ValueError):
            ScoreAgg(name)
    assert check_score_agg(lambda xs: sum(xs) / len(xs), [[6, 1, 2]]) == ["append", "subset"]
    assert check_score_agg(sum, [[1, 2, 6]]) == []
    with pytest.raises(ValueError):
        Query(1, 0, {"x": ("a",)})
    bad = Corpus(("x", "y"), local(spark, [("a", 1, -1)], "term string, doc_id long, impact long"), index.corpus.mentions, index.corpus.associations)
    with pytest.raises(ValueError):
        bad.check()


def test_entry_registers_oracles():
    import __spark_entry__ as e

    assert set(e.oracle_sql()) <= set(e.queries())


def test_stream_equals_batch(spark, tmp_path):
    from packrank.streaming import events as ev

    src = spark.read.parquet("/root/testdata/sf0.001/events.parquet")
    folder = str(tmp_path / "in")
    src.select("event_id", "ts", "user_id", "event_type", "value", "props").coalesce(1).write.parquet(folder)
    # An event far ahead closes all windows; one behind it is late.
    for i, ts in ((-1, "2031-01-01"), (-2, "2024-01-02")):
        time.sleep(1.1)
        spark.sql(f"SELECT {i}L event_id, TIMESTAMP '{ts}' ts, 0L user_id, 'click' event_type, 0D value, '{{}}' props").coalesce(1).write.mode("append").parquet(folder)
    got = []
    q = ev.each_snapshot(ev.window_scores(ev.read_events(spark, folder)), str(tmp_path / "cp"), lambda df, i: got.extend(map(tuple, df.collect())))
    q.awaitTermination(120)
    assert sorted(got) == rows(ev.window_scores(src)) and got
    assert ev.late_rows(q) == 1


def test_appended_stream_holds_each_posting_once(spark, tmp_path):
    from packrank.streaming import events as ev

    local(spark, [("a", d, d) for d in range(20)], "term string, doc_id long, impact long").repartition(3).write.parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema("term string, doc_id long, impact long").option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    store = lambda df, i: df.write.mode("overwrite").parquet(str(tmp_path / f"out/batch={i}"))
    ev.append_stream(stream, store, str(tmp_path / "cp")).awaitTermination(60)
    assert spark.read.parquet(str(tmp_path / "out")).select("doc_id").count() == 20


def test_postings_are_not_all_read(spark):
    """Long lists with a few large impacts: both methods end before the lists do, and the rest is not read."""
    p = [(t, d, 10_000 + 10 * d if d < 20 else 1 + d % 3) for t in ("a", "b") for d in range(3000)]
    m = [(t, d, d % 20 if d < 20 else 20 + d % 200) for t in ("x", "y") for d in range(3000)]
    a = [(i, i) for i in range(220)]
    c = Corpus(("x", "y"), local(spark, p, "term string, doc_id long, impact long"), local(spark, m, "etype string, doc_id long, entity_id long"), local(spark, a, "e_1 long, e_2 long"))
    banded = ix.bands(c.postings).cache()
    c.postings = banded
    cards = ix.cardinalities(banded, c.mentions)
    top, caps = ix.heavy(cards, c.mentions, 0.01)
    i, q = Index(c, banded, ix.band_stats(banded), caps, top, cards.cache()), Query(1, 3, {"x": ("a",), "y": ("b",)})
    want = rows(exact_topk(c, [q]))
    for o in (joint_topk(i, [q]), two_phase(i, [q], {"x": 3, "y": 3}, on_shortfall="stop")):
        assert rows(o.answers) == want
        assert 0 < sum(t[4] for t in o.trace) < o.trace[0][5]


def test_informed_schedule_and_merged_lists(index):
    q = Q[0]
    o = joint_topk(index, [q], Options(schedule="informed"))
    assert rows(o.answers) == rows(exact_topk(index.corpus, [q])) and o.planning >= 0
    with pytest.raises(ValueError):
        joint_topk(index, Q, Options(schedule="informed"))
    score = Counter()
    for r in index.corpus.postings.collect():
        score[r["doc_id"]] += r["impact"]
    got, read = merge_lists(index, ("a", "b", "c"), 5)
    want = sorted(score.items(), key=lambda x: (-x[1], x[0]))[:5]
    assert rows(got) == sorted(want) and read <= index.corpus.postings.count()


def test_append_keeps_heavy_entities_exact(spark, index):
    late = "doc_id % 4 = 1"
    p, m = index.corpus.postings.select("term", "doc_id", "impact"), index.corpus.mentions
    banded = ix.bands(p.where(f"NOT {late}"))
    top, caps = ix.heavy(ix.cardinalities(banded, m.where(f"NOT {late}")), m.where(f"NOT {late}"), 0.3)
    banded, top, caps = ix.append_documents(banded, top, caps, p.where(late), m.where(late))
    exact = {tuple(r)[:3]: (r["card"], r["score"]) for r in ix.cardinalities(p, m).collect()}
    heavy = {tuple(r)[:3]: (r["card"], r["score"]) for r in top.collect()}
    assert heavy and all(exact[k] == v for k, v in heavy.items())
    cap = {(r["term"], r["etype"]): r["max_card"] for r in caps.collect()}
    assert all(n <= cap[k[:2]] for k, (n, _) in exact.items() if k not in heavy)
    i = Index(Corpus(("x", "y"), banded, m, index.corpus.associations), banded, ix.band_stats(banded), caps, top)
    assert rows(joint_topk(i, Q).answers) == rows(exact_topk(index.corpus, Q))


def test_a_completion_attains_the_tight_bound(spark):
    """Unread documents with the frontier's impact, as many as the cap allows, for one new entity of each type, make a package worth the bound."""
    p = [("a", 1, 9), ("a", 2, 5), ("b", 3, 8), ("b", 4, 6)]
    c = Corpus(("x", "y"), local(spark, p, "term string, doc_id long, impact long"), local(spark, [("x", 1, 1), ("y", 3, 1)], "etype string, doc_id long, entity_id long"), local(spark, [(1, 1), (2, 2)], "e_1 long, e_2 long"))
    banded = ix.exact_blocks(c.postings, 1).cache()
    caps = local(spark, [("a", "x", 2), ("b", "y", 2)], "term string, etype string, max_card long")
    q = Query(1, 1, {"x": ("a",), "y": ("b",)})
    lists = Lists(Index(c, banded, ix.band_stats(banded), caps), [q])
    bound = lists.tight(q, 0, Scoring())
    more_p = c.postings.unionByName(local(spark, [("a", 10, 5), ("b", 11, 6)], "term string, doc_id long, impact long"))
    more_m = c.mentions.unionByName(local(spark, [("x", 2, 2), ("x", 10, 2), ("y", 4, 2), ("y", 11, 2)], "etype string, doc_id long, entity_id long"))
    got = rows(exact_topk(Corpus(c.types, more_p, more_m, c.associations), [q]))
    assert bound == 2 * 5 + 2 * 6 == got[0][-1]


def test_measures(spark, index):
    gain = measures.time_gained({1: 1.0, 2: 2.0, 3: 3.0}, {1: 2.0, 2: 2.0, 3: 2.0}, {1: 5.0, 2: 1.0, 3: 3.0}, spark, 3).orderBy("bin").collect()
    assert [(r["c"], r["difference"], r["saved"]) for r in gain] == [(1.0, 0.0, 0.0), (3.0, 1.0, -1.0), (5.0, -1.0, 1.0)]
    assert measures.relative_gain(1.0, 4.0) == 0.75 and abs(measures.slope([(1, 2), (2, 8), (4, 32)]) - 2) < 1e-9
    truth = exact_topk(index.corpus, Q)
    assert measures.recall(truth, truth, ["e_1", "e_2"]) == 1.0 and measures.recall(truth.where("query_id = 1"), truth, ["e_1", "e_2"]) < 1
    assert {r["what"] for r in measures.space(index.corpus, index.top).collect()} == {"postings", "mentions", "associations", "heavy"}
    lists = Lists(index, Q)
    assert choose(lists, Q) == "exact" and choose(lists, Q, few=1) == "joint"


def test_turns_of_long_conversations_stay_apart(spark, tmp_path):
    from packrank.sources.others import conversation_corpus

    rows = [(c, t, "user", "the and") for c in (1, 2) for t in (0, 7, 1000, 1007)]
    local(spark, rows, "conv_id long, turn long, role string, text string").write.parquet(str(tmp_path / "conversations.parquet"))
    c = conversation_corpus(spark, str(tmp_path))
    assert {r["impact"] for r in c.postings.collect()} == {1} and c.postings.count() == 16
    seen = c.mentions.where("etype = 'conversation'")
    assert seen.select("doc_id").distinct().count() == seen.count() == 8


def test_joined_candidates_hold_the_best_of_each_condition(spark, monkeypatch):
    """Few of all pairs are formed, and the best of each condition, ties included, are the same; too few pairs for a floor keep all."""
    from packrank.plans import exact

    rng = random.Random(5)
    left = [(i, i % 3, rng.randint(0, 40)) for i in range(200)]
    right = [(i, i % 3, rng.randint(0, 300)) for i in range(90)]
    a, b = local(spark, left, "e_1 long, nation int, s_1 long"), local(spark, right, "e_2 long, nation int, s_2 long")
    pairs = [(x[0], y[0], x[2] + y[2]) for x in left for y in right if x[1] == y[1]]
    monkeypatch.setattr(exact, "FIRST_LOOK", 40)
    conditions = {"e_1 % 4 = e_2 % 4": lambda p: p[0] % 4 == p[1] % 4, "true": lambda p: True}
    top = lambda ps: sorted(ps, key=lambda p: (-p[2], p[0], p[1]))[:5]
    got = list(map(tuple, exact.joined_candidates(a, b, "nation", [exact.F.expr(c) for c in conditions], 5).collect()))
    assert len(got) < len(pairs) // 4
    for test in conditions.values():
        assert top(p for p in got if test(p)) == top(p for p in pairs if test(p))
    assert rows(exact.joined_candidates(a, b, "nation", [exact.F.expr("e_1 = 7 AND e_2 = 1")], 5)) == sorted(pairs)


@pytest.mark.parametrize("name", ["toy_final_scores", "toy_bounds_trace", "synthetic_topk", "type_sweep", "document_sweep"])
def test_examples_and_sweeps_read_given_tables(spark, name):
    """Spark's answer is the SQL's over the given tables, and no row of it is made up."""
    import duckdb

    import __spark_entry__ as e

    folder = "/root/testdata/sf0.001"
    con = duckdb.connect()
    con.execute("SET timezone = 'UTC'")
    for t in "customer supplier part orders lineitem events".split():
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{folder}/{t}.parquet'")
    sql = e.oracle_sql()[name]
    assert "lineitem" in sql or "FROM events" in sql
    got = rows(e.queries()[name](spark, folder))
    assert got and got == sorted(con.sql(sql).fetchall())


def test_a_workload_moves_no_row_for_each_query(spark, index):
    """Many queries at once give what each gives alone; shuffles end before a query is looked at."""
    from packrank.plans.batch import workload_topk

    many = Q + [Query(10 + i, 1 + i % 4, {"x": ("abc"[i % 3], "b"), "y": ("c", "absent")[: 1 + i % 2]}) for i in range(6)]
    got = workload_topk(index.corpus, many)
    assert rows(got) == rows(exact_topk(index.corpus, many))
    plan = got._jdf.queryExecution().optimizedPlan().toString()
    assert plan.index("WindowGroupLimit") < plan.index("MapInArrow") < plan.index("Join", plan.index("MapInArrow"))


def test_pairs_of_groups_are_bounded_before_they_are_formed(spark, monkeypatch):
    """The best of each condition are those of full evaluation, of few pairs; lists end early where they can, and a condition with fewer than k pairs, or none, loses none."""
    from pyspark.sql import functions as F

    from packrank.plans import grouped

    monkeypatch.setattr(grouped, "FIRST_LOOK", 8)
    p = [(t, d, 10_000 + 10 * d if d < 20 else 1 + d % 3) for t in ("a", "b") for d in range(3000)]
    m = [(t, d, d % 20 if d < 20 else 20 + d % 200) for t in ("x", "y") for d in range(3000)]
    groups = local(spark, [(t, i, i % 3) for t in ("x", "y") for i in range(240) if i % 31], "etype string, entity_id long, grp int")
    side = lambda t, k: groups.where(F.col("etype") == t).select("grp", F.col("entity_id").alias(k))
    c = Corpus(("x", "y"), local(spark, p, "term string, doc_id long, impact long"), local(spark, m, "etype string, doc_id long, entity_id long"), side("x", "e_1").join(side("y", "e_2"), "grp").select("e_1", "e_2"))
    banded = ix.bands(c.postings).cache()
    c.postings = banded
    cards = ix.cardinalities(banded, c.mentions)
    top, caps = ix.heavy(cards, c.mentions, 0.01)
    q = Query(1, 3, {"x": ("a",), "y": ("b", "a")})
    asked = local(spark, [("x", "a"), ("y", "a"), ("y", "b")], "etype string, term string")
    early = {"all": F.lit(True), "some": F.expr("(e_1 + e_2) % 4 = 1")}
    late = early | {"two": F.expr("e_1 = 22 AND e_2 IN (25, 28)"), "none": F.expr("e_1 < 0")}
    met = ix.write_met(banded, c.mentions, asked, f"{grouped.durable(asked).inputFiles()[0].rsplit('/', 1)[0]}-met")
    for kept, joined in ((early, met), (late, None)):
        o = grouped.grouped_topk(Index(c, banded, ix.band_stats(banded), caps, top, cards, joined), groups, q, kept)
        want = [(n, *r[1:]) for n, x in kept.items() for r in rows(exact_topk(Corpus(c.types, c.postings, c.mentions, c.associations.where(x)), [q]))]
        assert rows(o.answers) == sorted(want)
        if kept is early:
            assert o.candidates.count() < c.associations.count() // 20
            assert sum(t[4] for t in o.trace) < o.trace[0][5]


def test_density_sweep_lists_no_pairs(spark, monkeypatch):
    """The joint sweep gives its SQL's rows where the table of all pairs is kept from it."""
    import duckdb

    import __spark_entry__ as e
    from packrank.sources import orders

    monkeypatch.setattr(orders, "associations", lambda s, d, n: local(s, [], "e_1 long, e_2 long"))
    monkeypatch.setitem(spark.__dict__, "_packrank_index", {})
    monkeypatch.setitem(spark.__dict__, "_packrank_met", {})
    folder, con = "/root/testdata/sf0.001", duckdb.connect()
    for t in "customer supplier part orders lineitem".split():
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{folder}/{t}.parquet'")
    got = rows(e.queries()["density_sweep_joint"](spark, folder))
    assert got and got == sorted(con.sql(e.oracle_sql()["density_sweep_joint"]).fetchall())
