"""Distributed evaluation against the exact one; sources, streams, statistics, SQL recursion."""

import random

import duckdb
import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F
from pyspark.sql import types as T
from ruleflow.functions import reference as R
from ruleflow.functions import stats
from ruleflow.operators import relations, sqlrec
from ruleflow.operators import tables as ops
from ruleflow.operators.fixpoint import Evaluation
from ruleflow.operators.relations import bind
from ruleflow.operators.solve import METHODS, ask, solve
from ruleflow.plans.lang import Atom, RuleError, Var, parse
from ruleflow.sources import workloads as W
from ruleflow.streaming.incremental import StreamingFixpoint, first_seen, windowed_counts

SF = "/root/testdata/sf0.001"
X, Y = Var("X"), Var("Y")


def frame(spark, rows, n=2):
    """A table whose size the planner knows, so that it may be evaluated in one task."""
    cells = list(rows)
    return bind(spark.createDataFrame(pa.table({f"a{i}": pa.array([r[i] for r in cells], pa.int64()) for i in range(n)})))


def rows(df):
    return {tuple(r) for r in df.collect()}


@pytest.mark.parametrize("method", METHODS)
def test_methods_give_exact_answers(spark, method):
    rng = random.Random(len(method))
    fam = {(rng.randint(1, 7), rng.randint(1, 7)) for _ in range(7)}
    want = R.matching(R.fixpoint(W.KIN, {"fam": fam})["kin"], Atom("kin", (min(fam)[0], Y)))
    query, base = Atom("kin", (min(fam)[0], Y)), {"fam": frame(spark, fam)}
    got = solve(spark, W.KIN, query, base, method, count_firings=True, engine="task")
    assert rows(got.answers) == want and got.answers.count() == len(want)
    assert got.metrics.all_firings > 0 and got.metrics.space >= len(want) and got.metrics.engine == "task"
    if method in ("fixpoint", "demand_subsuming", "tabled_focus"):  # the distributed waves count the same
        far = solve(spark, W.KIN, query, base, method, count_firings=True, engine="waves")
        assert rows(far.answers) == want and far.metrics.engine == "waves"
        assert {k: v for k, v in far.metrics.firings.items() if v} == {k: v for k, v in got.metrics.firings.items() if v}
        assert (far.metrics.inferred, far.metrics.maps, far.metrics.waves, far.metrics.products) == (got.metrics.inferred, got.metrics.maps, got.metrics.waves, got.metrics.products)


def test_points_to_and_order(spark):
    rng = random.Random(1)
    base = {k: {(rng.randint(1, 6), rng.randint(1, 6)) for _ in range(4)} for k in ("address_of", "copy", "load", "store")}
    want = R.fixpoint(W.POINTS_TO, base)["pt"]
    tables = {k: frame(spark, v) for k, v in base.items()}
    for order in ("any", "demand_first"):
        assert rows(solve(spark, W.POINTS_TO, Atom("pt", (X, Y)), tables, order=order).answers) == want
    some = min(want)
    assert ask(spark, W.POINTS_TO, Atom("pt", some), tables) and not ask(spark, W.POINTS_TO, Atom("pt", (99, 99)), tables)


def test_edge_cases(spark):
    query = Atom("kin", (X, Y))
    assert solve(spark, W.KIN, query, {"fam": frame(spark, [])}).answers.count() == 0
    assert solve(spark, W.KIN, Atom("kin", (9, Y)), {"fam": frame(spark, [(1, 2)])}).answers.count() == 0
    assert rows(solve(spark, W.KIN, query, {"fam": frame(spark, [(1, 1)])}).answers) == {(1, 1)}
    assert frame(spark, [(1, None), (1, 2), (1, 2)]).count() == 1
    with pytest.raises(RuleError):
        bind(spark.createDataFrame([([1],)], "a array<int>"))
    with pytest.raises(RuleError):
        Evaluation(spark, W.KIN, {})
    typed, _ = parse("p(X) <- a(X). p(X) <- b(X).")
    with pytest.raises(RuleError):
        Evaluation(spark, typed, {"a": bind(spark.createDataFrame([("x",)], "v string")), "b": frame(spark, [(1,)], 1)})


def test_constants_repeats_negation_and_facts(spark):
    program, _ = parse("loop(X) <- e(X, X). one(Y, 'to') <- e(1, Y). lone(X) <- node(X), not e(X, X). node(X) <- e(X, Y). node(7) <- e(1, 2). extra(5).")
    result = Evaluation(spark, program, {"e": frame(spark, [(1, 1), (1, 2), (3, 3), (2, 1)])}).run().relations
    assert rows(result["loop"].facts()) == {(1,), (3,)} and rows(result["one"].facts()) == {(1, "to"), (2, "to")}
    assert rows(result["lone"].facts()) == {(2,), (7,)} and rows(result["extra"].facts()) == {(5,)}


def test_many_rules_as_data(spark):
    chain = [(f"k{i}", f"k{i + 1}") for i in range(6)]
    unary = W.unary_rules(chain)
    names = {c: f"k{i}" for i, c in enumerate(sorted({x for e in chain for x in e}))}
    want = R.fixpoint(unary, {names["k0"]: {(1,), (2,)}})
    base = {"sub_class": bind(spark.createDataFrame(chain, "a string, b string")), "member": bind(spark.createDataFrame([(1, "k0"), (2, "k0")], "i long, c string"))}
    got = rows(solve(spark, W.MEMBERS, Atom("class", (X, Y)), base).answers)
    assert got == {(i, c) for c in names for (i,) in want[names[c]]}


def test_streamed_equals_batch(spark, tmp_path):
    fam = [(1, 2), (2, 3), (3, 4), (1, 3), (4, 2)]
    whole = rows(solve(spark, W.KIN, Atom("kin", (X, Y)), {"fam": frame(spark, fam)}, "fixpoint").answers)
    live = StreamingFixpoint(spark, W.KIN, "fam", "a long, b long")
    for part in (fam[3:], fam[:3], fam[2:4]):  # late and repeated facts are just facts
        live.batch(spark.createDataFrame(part, "a long, b long"))
    assert rows(live.facts("kin")) == whole and live.facts("kin").count() == len(whole) == 11
    source = tmp_path / "in"
    for k, part in enumerate((fam[:2], fam[2:])):
        spark.createDataFrame(part, "a long, b long").coalesce(1).write.mode("append").json(str(source))
    again = StreamingFixpoint(spark, W.KIN, "fam", "a long, b long")
    again.start(spark.readStream.schema("a long, b long").option("maxFilesPerTrigger", 1).json(str(source)), str(tmp_path / "state")).awaitTermination()
    assert rows(again.facts("kin")) == whole


def test_windows_over_a_stream(spark, tmp_path):
    events = spark.read.parquet(f"{SF}/events.parquet")
    events.select("ts", "event_id", "event_type").write.parquet(str(tmp_path / "e"))
    stream = spark.readStream.schema("ts timestamp, event_id long, event_type string").parquet(str(tmp_path / "e"))
    query = windowed_counts(stream, "1 hour", late="30 days").writeStream.format("memory").queryName("counted").outputMode("complete").option("checkpointLocation", str(tmp_path / "c")).trigger(availableNow=True).start()
    query.awaitTermination()
    assert rows(spark.table("counted")) == rows(windowed_counts(events, "1 hour"))
    assert first_seen(events.unionByName(events)).count() == events.count()


def test_statistics(spark):
    base = {"fam": frame(spark, [(1, 2), (1, 3), (2, 3), (4, 3)])}
    done = Evaluation(spark, W.KIN, base).run()
    relations = {**base, "kin": done.relations["kin"].facts()}
    assert stats.fanout(base["fam"], ["c1"], ["c0"]).first()[0] == 2 and stats.fanout(base["fam"], ["c1"], ["c0"], True).first()[0] == 2
    assert stats.size(base["fam"]) == 4 and stats.domain([base["fam"].select("c0"), base["fam"].select("c1")]).first()[0] == 4
    exact = {r["rule"]: r["firings"] for r in stats.exact_firings(W.KIN, relations).collect()}
    whole = R.fixpoint(W.KIN, {"fam": rows(base["fam"])})["kin"]
    assert exact == {"r1": 4, "r2": sum(1 for u, v in rows(base["fam"]) for a in whole for b in whole if a[0] == u and b[0] == v)}
    advice = stats.advise(spark, W.KIN, Atom("kin", (X, Y)), relations).collect()
    times = {r["method"]: r["predicted_time"] for r in advice}
    assert times["demand_subsuming"] <= times["demand_variant"] and times["tabled_subsuming"] <= times["magic"]
    assert stats.program_table(spark, W.KIN, Atom("kin", (1, Y))).count() == len(METHODS)


def test_sql_recursion_is_limited(spark):
    edges = frame(spark, [(1, 2), (2, 3), (3, 4)])
    assert len(rows(sqlrec.native(spark, edges))) == 6
    assert rows(sqlrec.unrolled(spark, W.CLOSURE, {"edge": edges}, "reach", 3)) == rows(sqlrec.native(spark, edges))
    with pytest.raises(Exception, match="raise `depth`"):  # a third level has one more
        rows(sqlrec.unrolled(spark, W.CLOSURE, {"edge": edges}, "reach", 2))
    with pytest.raises(Exception, match="raise `levels`"):
        rows(sqlrec.native(spark, edges, 2))
    chain = frame(spark, [(i, i + 1) for i in range(6)])  # a second recursive hypothesis sees the last level only
    assert rows(sqlrec.native_nonlinear(spark, chain)) < rows(sqlrec.native(spark, chain))
    ring = frame(spark, [(1, 2), (2, 1)])  # ends at the level limit only, which is an error
    with pytest.raises(Exception, match="raise `levels`"):
        rows(sqlrec.native(spark, ring, 4))
    family = frame(spark, [(1, 2), (2, 3)])  # the running example can be written down, but both references see one level, and bags grow without end on rings
    assert rows(sqlrec.native_kin(spark, family)) == {(1, 2), (2, 3)}


def test_joins(spark):
    a = spark.createDataFrame([(1, 10), (1, 11), (2, 12)], "k long, v long")
    b = spark.createDataFrame([(1, "x"), (2, "y"), (2, "z")], "k long, w string")
    want = rows(a.join(b, "k"))
    assert rows(ops.salted_join(a, b, ["k"], 3)) == want
    for strategy in ("auto", "merge", "hash", "broadcast"):
        assert rows(ops.equi_join(a, b, ["k"], strategy)) == want


def test_pushdown_and_pruning(spark):
    plan = W.table(spark, SF, "orders").where(F.col("o_totalprice") > 200000).select("o_orderkey")._jdf.queryExecution().executedPlan().toString()
    assert "PushedFilters: [IsNotNull(o_totalprice), GreaterThan(o_totalprice" in plan and "o_orderdate" not in plan


def test_sources_round_trip(spark, tmp_path):
    nation = W.table(spark, SF, "nation")
    for kind in ("json", "orc", "csv", "parquet"):
        path = str(tmp_path / kind)
        nation.write.format(kind).option("header", "true").save(path)
        reader = spark.read.format(kind).schema(nation.schema)
        assert rows((reader.option("header", "true") if kind == "csv" else reader).load(path)) == rows(nation)


def test_one_task_hands_over_at_its_bounds(spark, monkeypatch):
    from ruleflow.operators import onetask

    chain = {"edge": bind(spark.range(40).select(F.col("id").alias("a"), (F.col("id") + 1).alias("b")))}
    assert onetask.reads_little(chain) and not onetask.reads_little({"edge": spark.createDataFrame([(1, 2)], "a long, b long")})
    whole = solve(spark, W.CLOSURE, Atom("reach", (X, Y)), chain, "fixpoint")
    assert whole.metrics.engine == "task" and whole.answers.count() == 820
    typed = {"edge": bind(spark.range(3).select(F.col("id").cast("double").alias("a"), (F.col("id") + 1).cast("double").alias("b")))}
    far = solve(spark, W.CLOSURE, Atom("reach", (X, Y)), typed, "fixpoint")
    assert far.metrics.engine == "waves" and far.answers.count() == 6
    with pytest.raises(RuleError):
        solve(spark, W.CLOSURE, Atom("reach", (X, Y)), typed, "fixpoint", engine="task")
    program, base = W.CLOSURE, {"edge": [np.arange(40), np.arange(40) + 1]}
    code = {"#": range(41)}
    for name, most in (("MOST_STORED", 100), ("MOST_ROWS", 100)):
        with monkeypatch.context() as m:
            m.setattr(onetask, name, most)
            with pytest.raises(onetask.TooLarge):
                onetask.TaskEvaluation(program, base, code, "demand_first").run()
    with monkeypatch.context() as m:
        m.setattr(onetask, "BLOCK", 7)  # joins in many blocks
        assert onetask.TaskEvaluation(program, base, code, "demand_first").run().relations["reach"].rows == 820


def test_negated_rules_go_by_strata(spark):
    program, _ = parse("p(X) <- n(X), not q(X). q(X) <- e(X). r(X) <- n(X), not p(X).")
    base = {"n": frame(spark, [(1,), (2,), (3,)], 1), "e": frame(spark, [(1,)], 1)}
    for engine in ("task", "waves"):
        assert rows(solve(spark, program, Atom("p", (X,)), base, "fixpoint", engine=engine).answers) == {(2,), (3,)}
        assert rows(solve(spark, program, Atom("r", (X,)), base, "fixpoint", engine=engine).answers) == {(1,)}
    with pytest.raises(RuleError):
        solve(spark, program, Atom("p", (X,)), base)
    with pytest.raises(RuleError):
        Evaluation(spark, program, base)
    with pytest.raises(RuleError):
        solve(spark, parse("p(X) <- n(X), not q(X). q(X) <- n(X), not p(X).")[0], Atom("p", (X,)), base, "fixpoint")


def test_stream_survives_failed_waves_and_restarts(spark, tmp_path, monkeypatch):
    state, edges = str(tmp_path / "state"), "a long, b long"
    live = StreamingFixpoint(spark, W.CLOSURE, "edge", edges, state=state)
    live.batch(spark.createDataFrame([(1, 2), (2, 3)], edges))
    late = spark.createDataFrame([(3, 4)], edges)
    store = Evaluation._store

    def fail(self, found, wave):
        raise OSError("lost")

    monkeypatch.setattr(Evaluation, "_store", fail)
    with pytest.raises(OSError):
        live.batch(late)
    monkeypatch.setattr(Evaluation, "_store", store)
    want = {(a, b) for a in (1, 2, 3) for b in (2, 3, 4) if a < b}
    again = StreamingFixpoint(spark, W.CLOSURE, "edge", edges, state=state)  # a new driver goes on where the last step ended
    assert rows(again.facts("reach")) == want
    live.batch(late)  # the same object, the batch delivered a second time
    assert rows(live.facts("reach")) == want and live.facts("reach").count() == 6
    third = StreamingFixpoint(spark, W.CLOSURE, "edge", edges, state=state)
    third.batch(spark.createDataFrame([(4, 5)], edges))
    assert rows(third.facts("reach")) == want | {(a, 5) for a in range(1, 5)}


def test_large_relations_are_not_shuffled_for_few_rows(spark, monkeypatch):
    from ruleflow.operators import fixpoint

    monkeypatch.setattr(fixpoint, "LARGE_GENERATION", 1)
    e = Evaluation(spark, W.CLOSURE, {"edge": frame(spark, [(1, 2), (2, 3), (3, 4)])}, count_firings=False).run()
    assert rows(e.relations["reach"].facts()) == {(a, b) for a in (1, 2, 3) for b in (2, 3, 4) if a < b}
    new = spark.createDataFrame([(1, 2), (9, 9)], "c0 long, c1 long")
    found = e._unknown("reach", new)
    assert rows(found) == {(9, 9)}
    plan = found._jdf.queryExecution().executedPlan().toString()
    assert "BroadcastHashJoin" in plan and "hashpartitioning" not in plan


def test_source_errors_are_raised(spark):
    from pyspark.sql import Observation
    from py4j.protocol import Py4JError

    class Broken(Observation):
        @property
        def get(self):
            raise Py4JError("connection lost")

    with pytest.raises(Py4JError):
        relations.observed(Broken())
    kept = relations.Relation(spark, "p", [T.LongType()])
    (n, folder) = relations.write_wave(spark, {"p": spark.range(5).toDF("c0").where("c0 < 0")}, {"p": kept})["p"]
    assert n == 0


def test_rules_as_data_and_inlining(spark):
    from ruleflow.plans.normal import inline
    from ruleflow.plans.shapes import as_data

    program, _ = parse("a(X, Y) <- e(X, Y). b(X, Y) <- f(X, Y). a(X, Z) <- a(X, Y), b(Y, Z). b(X, Z) <- b(X, Y), a(Y, Z). e(1, 2). f(2, 3). e(3, 1).")
    want = R.fixpoint(program, {})
    shaped = as_data(program)
    base = {p: bind(spark.createDataFrame(r, ", ".join(f"p{i} string" for i in range(len(r[0]))))) for p, r in shaped.tables.items()}
    assert sorted(map(len, shaped.tables.values())) == [2, 2]
    got = rows(solve(spark, shaped.program, Atom("holds2", (Var("P"), X, Y)), base, "fixpoint", engine="task").answers)
    assert {r[1:] for r in got if r[0] == "a"} == want["a"] and {r[1:] for r in got if r[0] == "b"} == want["b"]
    nested, _ = parse("top(X, Z) <- mid(X, Y), mid(Y, Z). mid(X, Y) <- low(X, Y). mid(X, 7) <- low(X, X). low(X, Y) <- e(Y, X).")
    flat = inline(nested, {"top"})
    base = {"e": {(1, 2), (2, 2), (3, 2), (2, 1), (7, 7)}}
    assert flat.derived == {"top"} and R.fixpoint(flat, base)["top"] == R.fixpoint(nested, base)["top"]


def test_views_explanations_and_guards(spark):
    from ruleflow.operators import catalog

    base = {"fam": frame(spark, [(1, 2), (2, 3)])}
    done = solve(spark, W.KIN, Atom("kin", (X, Y)), base, "fixpoint", engine="task")
    assert catalog.register(done.relations, "out_") == ["out_kin"] and spark.table("out_kin").count() == 2
    text = catalog.explain(spark, W.KIN, Atom("kin", (1, Y)), base)
    assert "kin^bf" in text and "Physical Plan" in text and "d_kin_bf" in text
    odd = catalog.guard(spark.range(5).toDF("n"), lambda n: n % 2 == 1, "n")
    assert rows(odd) == {(1,), (3,)}
    twice = catalog.facts_by(spark.range(2).toDF("n"), lambda p: p.loc[p.index.repeat(2)].assign(m=7), "n long, m long")
    assert twice.count() == 4


def test_rate_source(spark):
    from ruleflow.streaming.incremental import rate_pairs

    stream = rate_pairs(spark)
    assert stream.isStreaming and [f.name for f in stream.schema] == ["a", "b"]


def test_growth_on_worst_case_data(spark):
    """Variant methods grow with the square of the relation, subsuming ones in proportion; focus lowers the returns of points-to."""
    from ruleflow.golds import GOLD

    of = {(m, facts): (firings, returns, space) for facts, m, _, firings, returns, space in GOLD["figure_kin_free"][1]}
    for way in ("demand", "tabled"):
        assert of[f"{way}_variant", 64][0] > 3 * of[f"{way}_variant", 32][0] and of[f"{way}_subsuming", 64][0] < 2.2 * of[f"{way}_subsuming", 32][0]
        assert of[f"{way}_subsuming", 64][2] < of[f"{way}_variant", 64][2]
    assert of["tabled_subsuming", 64][2] < of["demand_subsuming", 64][2]
    points = {(m, facts): returns for facts, m, _, _, returns, _ in GOLD["figure_points_bound"][1]}
    assert points["tabled_focus", 288] < points["tabled_subsuming", 288]


LIGHT = ["kin_free_demand_subsuming_m20", "points_demand_subsuming_m10", "onto_rules_961_demand_subsuming", "onto_closure_sqlrec", "join_range", "join_asof", "agg_cube", "win_session", "win_sliding", "fn_map", "stat_fanout", "patterns_variant", "firings_points"]


@pytest.mark.parametrize("name", LIGHT)
def test_queries_against_sql(spark, name):
    from ruleflow import queries

    con = duckdb.connect()
    for t in ("nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "pages"):
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    got = queries.QUERIES[name](spark, SF)
    want = con.sql(queries.SQL[name])
    assert sorted(got.columns) == sorted(want.columns)
    order = sorted(got.columns)
    assert sorted(map(repr, (tuple(r[c] for c in order) for r in got.collect()))) == sorted(map(repr, want.select(*order).fetchall()))


def test_small_generations_merge_and_large_ones_stay(spark, monkeypatch):
    monkeypatch.setattr(relations, "MOST_GENERATIONS", 3)
    monkeypatch.setattr(relations, "LARGE_GENERATION", 5)
    kept = relations.Relation(spark, "p", [T.LongType()])
    for wave, rows in enumerate([6, 1, 2, 7, 3, 1]):
        df = spark.range(wave * 10, wave * 10 + rows).toDF("c0")
        for n, folder in relations.write_wave(spark, {"p": df}, {"p": kept}).values():
            kept.put(wave, n, folder)
        kept.take(False)
        kept.settle()
    assert sorted(n for n, _ in kept.taken) == [6, 7, 7]
    assert {r[0] for r in kept.facts().collect()} == {w * 10 + i for w, rows in enumerate([6, 1, 2, 7, 3, 1]) for i in range(rows)}
    assert kept.facts().count() == kept.rows == 20


def test_methods_share_one_job():
    from ruleflow import queries

    assert {f"kin_{m}_m20" for m in METHODS} <= set(queries.QUERIES)
    for head in ("kin_", "kin_free_", "points_bound_"):
        of_methods = [n for n in queries.QUERIES if any(n.startswith(f"{head}{m}_m") for m in METHODS)]
        assert len(of_methods) >= 7 and len({queries.SQL[n] for n in of_methods}) == 1


@pytest.mark.parametrize(("name", "relation", "n"), [("tree_bound_focus", "fam", 1999), ("onto_closure_all_magic", "edge", 1431), ("onto_closure_magic", "edge", 961)])
def test_tree_and_closure_read_whole_tables(spark, monkeypatch, name, relation, n):
    from ruleflow import queries

    def stop(spark, program, query, base, method, **how):
        raise StopIteration(base[relation].count())

    monkeypatch.setattr(queries, "solve", stop)
    with pytest.raises(StopIteration) as said:
        queries.QUERIES[name](spark, "/root/testdata/sf0.01")
    assert said.value.value == n
