"""One query per method, baseline, measure, workload and operator, with the SQL that must give the same rows."""

from __future__ import annotations

import uuid
from collections.abc import Callable
from concurrent.futures import ThreadPoolExecutor

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import golds
from .functions import stats
from .operators import catalog, sqlrec
from .operators import tables as ops
from .operators.relations import bind, shared_folder, stored
from .operators.solve import METHODS, solve
from .plans.cost import beats_variant, program_space, program_time
from .plans.lang import Atom, Var, merge_queries
from .plans.patterns import annotate, subsuming_patterns, variant_patterns
from .plans.rewrite import demand_rewrite
from .plans.shapes import as_data
from .sources import generators
from .sources import workloads as W
from .sources.workloads import table
from .streaming import incremental

X, Y = Var("X"), Var("Y")
QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}


def _digits_by_three(keys):
    """Whether the sum of the decimal digits is a multiple of three."""
    return keys.map(lambda k: sum(map(int, str(k))) % 3 == 0)


def _add(name: str, query, sql: str | None = None) -> None:
    QUERIES[name] = query
    if sql:
        SQL[name] = sql


def _pairs(df: DataFrame, a: str = "x", b: str = "y") -> DataFrame:
    return df.select(F.col("c0").alias(a), F.col("c1").alias(b))


# ---- rules: the running example ------------------------------------------------------------------
_HOP = "hop AS (SELECT a.o_custkey AS src, b.o_custkey AS dst, a.o_orderpriority AS prio FROM orders a JOIN orders b ON b.o_orderkey = a.o_orderkey + 1 WHERE a.o_orderkey % {m} = 0)"
_KIN = """r(x, y) USING KEY (x, y) AS (SELECT src, dst FROM fam UNION
  SELECT DISTINCT h.x, b.y FROM (SELECT DISTINCT a.y AS x, f.dst AS v FROM fam f JOIN recurring.r a ON a.x = f.src) h JOIN recurring.r b ON b.x = h.v
  WHERE NOT EXISTS (SELECT 1 FROM recurring.r k WHERE k.x = h.x AND k.y = b.y))"""


_TOP = "(SELECT {0} FROM {1} GROUP BY {0} ORDER BY count(*) DESC, {0} LIMIT 1)"


def _kin_sql(m: int, bound: bool, fam: str = "SELECT DISTINCT src, dst FROM hop") -> str:
    where = f" WHERE x = {_TOP.format('src', 'fam')}" if bound else ""
    return f"WITH RECURSIVE {_HOP.format(m=m)}, fam AS ({fam}), {_KIN} SELECT x, y FROM r{where}"


def _kin(method: str, m: int, bound: bool, **how):
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        base = W.fam(spark, sf_dir, m)
        first = W.busiest(base, "fam") if bound else X
        return _pairs(solve(spark, W.KIN, Atom("kin", (first, Y)), base, method, **how).answers)

    return query


for _m in METHODS:  # every method on one job, the source with most edges bound, and both free
    _add(f"kin_{_m}_m20", _kin(_m, 20, True), _kin_sql(20, True))
    _add(f"kin_free_{_m}_m20", _kin(_m, 20, False), _kin_sql(20, False))
for _m in ("fixpoint", "demand_subsuming", "tabled_subsuming"):  # the same in distributed waves, whatever the size
    _add(f"kin_free_{_m}_m20_waves", _kin(_m, 20, False, engine="waves"), _kin_sql(20, False))
_add("kin_m15_subsuming", _kin("demand_subsuming", 15, False), _kin_sql(15, False))
_add("kin_split_subsuming_m15", _kin("demand_subsuming", 15, False, split=True), _kin_sql(15, False))
_add("kin_bound_focus_m15", _kin("demand_focus", 15, True), _kin_sql(15, True))


def _tree(method: str):
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        base = W.fam_tree(spark, sf_dir)
        return _pairs(solve(spark, W.KIN, Atom("kin", (W.least_source(base, "fam"), Y)), base, method, split=True).answers)

    return query


_add("tree_bound_focus", _tree("demand_focus"))  # no SQL: the whole tree's fixpoint takes too long there
_add("tree_bound_tabled_focus", _tree("tabled_focus"))


def _users(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _pairs(solve(spark, W.KIN, Atom("kin", (X, Y)), W.fam_users(spark, sf_dir, "error"), "demand_subsuming").answers)


_add("kin_users_error", _users, _kin_sql(1, False, "SELECT DISTINCT a.user_id AS src, b.user_id AS dst FROM events a JOIN events b ON b.event_id = a.event_id + 1 WHERE a.event_type = 'error'"))

# ---- rules: points-to ----------------------------------------------------------------------------
_POINTS = """stmt AS (SELECT DISTINCT src, dst, prio FROM hop),
p(x, y) USING KEY (x, y) AS (SELECT DISTINCT src, dst FROM stmt WHERE prio = '1-URGENT' UNION
  SELECT DISTINCT x, y FROM (
    SELECT s.src AS x, a.y FROM stmt s JOIN recurring.p a ON a.x = s.dst WHERE s.prio = '2-HIGH'
    UNION ALL SELECT h.x, b.y FROM (SELECT DISTINCT s.src AS x, a.y AS r FROM stmt s JOIN recurring.p a ON a.x = s.dst WHERE s.prio = '3-MEDIUM') h JOIN recurring.p b ON b.x = h.r
    UNION ALL SELECT h.x, b.y FROM (SELECT DISTINCT a.y AS x, s.dst AS s FROM stmt s JOIN recurring.p a ON a.x = s.src WHERE s.prio = '5-LOW') h JOIN recurring.p b ON b.x = h.s) n
  WHERE NOT EXISTS (SELECT 1 FROM recurring.p k WHERE k.x = n.x AND k.y = n.y))"""


def _points_sql(m: int, bound: bool) -> str:
    where = f" WHERE x = {_TOP.format('src', 'busy')}" if bound else ""
    busy = ", busy AS (SELECT src FROM stmt WHERE prio = '1-URGENT')" if bound else ""
    return f"WITH RECURSIVE {_HOP.format(m=m)}, {_POINTS}{busy} SELECT x, y FROM p{where}"


def _points(method: str, m: int, bound: bool = False, **how):
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        base = W.statements(spark, sf_dir, m)
        first = W.busiest(base, "address_of") if bound else X  # it points to something, so the answer isn't empty
        return _pairs(solve(spark, W.POINTS_TO, Atom("pt", (first, Y)), base, method, **how).answers)

    return query


for _m in METHODS:
    _add(f"points_{_m}_m10", _points(_m, 10), _points_sql(10, False))
    _add(f"points_bound_{_m}_m10", _points(_m, 10, True), _points_sql(10, True))
_add("points_demand_subsuming_m10_waves", _points("demand_subsuming", 10, engine="waves"), _points_sql(10, False))
_add("points_focus_m8", _points("demand_focus", 8, True), _points_sql(8, True))
_add("points_real_m5", _points("demand_subsuming", 5, split=True), _points_sql(5, False))
for _m in ("fixpoint", "demand_focus", "tabled_focus"):  # the program of about 2,430 statements, its first argument bound
    _add(f"points_real_bound_{_m}_m5", _points(_m, 5, True, split=True), _points_sql(5, True))

# ---- rules: ontology -----------------------------------------------------------------------------
_EDGES = """edges AS (SELECT DISTINCT * FROM (
  SELECT p_name AS child, p_type AS parent FROM part UNION ALL SELECT p_type, 'Part' FROM part UNION ALL SELECT 'size' || p_size, p_brand FROM part
  UNION ALL SELECT p_brand, 'Part' FROM part UNION ALL SELECT 'n' || n_nationkey, 'r' || n_regionkey FROM nation UNION ALL SELECT 'r' || n_regionkey, 'Place' FROM nation))"""
_EDGES_961 = _EDGES + ", e AS (SELECT child, parent FROM edges ORDER BY child, parent LIMIT 961)"
_MEMBER_654 = "m AS (SELECT DISTINCT item, class FROM (SELECT p_partkey AS item, p_name AS class FROM part UNION ALL SELECT p_partkey, 'size' || p_size FROM part) ORDER BY item, class LIMIT 654)"


def _onto_closure(how: str, most: int | None = None, **more):
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        edges = {"edge": bind(W.class_edges(spark, sf_dir, most))}
        if how == "sqlrec":
            return _pairs(sqlrec.native(spark, edges["edge"], 20), "child", "parent")
        if how == "unrolled":
            return _pairs(sqlrec.unrolled(spark, W.CLOSURE, edges, "reach", 4), "child", "parent")
        return _pairs(solve(spark, W.CLOSURE, Atom("reach", (X, Y)), edges, how, **more).answers, "child", "parent")

    return query


for _how in ("fixpoint", "demand_subsuming", "tabled_variant", "magic", "sqlrec", "unrolled"):
    _add(f"onto_closure_{_how}", _onto_closure(_how, 961), f"WITH RECURSIVE {_EDGES_961}, r(child, parent) AS (SELECT child, parent FROM e UNION SELECT r.child, e.parent FROM r JOIN e ON r.parent = e.child) SELECT child, parent FROM r")
    _add(f"onto_closure_all_{_how}", _onto_closure(_how), f"WITH RECURSIVE {_EDGES}, r(child, parent) AS (SELECT child, parent FROM edges UNION SELECT r.child, e.parent FROM r JOIN edges e ON r.parent = e.child) SELECT child, parent FROM r")
_add("onto_closure_all_waves", _onto_closure("demand_subsuming", None, engine="waves"), SQL["onto_closure_all_fixpoint"])


def _onto_members(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Two rules over a table of 961 class edges and 654 memberships."""
    base = {"sub_class": bind(W.class_edges(spark, sf_dir, 961)), "member": bind(W.memberships(spark, sf_dir))}
    return _pairs(solve(spark, W.MEMBERS, Atom("class", (X, Y)), base, "demand_subsuming").answers, "item", "class")


_ONTO = f"WITH RECURSIVE {_EDGES_961}, {_MEMBER_654}, r(item, class) AS (SELECT item, class FROM m UNION SELECT r.item, e.parent FROM r JOIN e ON r.class = e.child)"
_add("onto_members_as_facts", _onto_members, f"{_ONTO} SELECT item, class FROM r")


def _onto_rules(method: str):
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        """A program of one rule for each class edge and one fact for each membership: the items of the class of all parts."""
        program, names = W.ontology(spark, sf_dir)
        found = solve(spark, program, Atom(names["Part"], (X,)), {}, method).answers
        return found.select(F.col("c0").alias("item"))

    return query


for _m in METHODS:
    _add(f"onto_rules_961_{_m}", _onto_rules(_m), f"{_ONTO} SELECT item FROM r WHERE class = 'Part'")


def _onto_shaped(engine: str):
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        """The same rules turned into rows of a rule table by their shape, every class asked for."""
        program, names = W.ontology(spark, sf_dir)
        shaped = as_data(program)
        base = {p: bind(spark.createDataFrame(rows, ", ".join(f"p{i} string" for i in range(len(rows[0]))))) for p, rows in shaped.tables.items()}
        found = solve(spark, shaped.program, Atom("holds1", (X, Y)), base, "demand_subsuming", engine=engine).answers
        classes = spark.createDataFrame([(n, c) for c, n in names.items()], "c0 string, class string")
        return found.join(F.broadcast(classes), "c0").select(F.col("c1").alias("item"), "class")  # as many rows as the program has predicates

    return query


_add("onto_rules_961_as_data", _onto_shaped("task"), f"{_ONTO} SELECT item, class FROM r")
_add("onto_rules_961_as_data_waves", _onto_shaped("waves"), f"{_ONTO} SELECT item, class FROM r")

# ---- measures ------------------------------------------------------------------------------------


def _firings_kin(spark: SparkSession, sf_dir: str) -> DataFrame:
    base = W.fam(spark, sf_dir, 20)
    done = solve(spark, W.KIN, Atom("kin", (X, Y)), base, "fixpoint")
    return stats.exact_firings(W.KIN, {**base, "kin": done.relations["kin"]})


_add("firings_kin_free", _firings_kin, f"WITH RECURSIVE {_HOP.format(m=20)}, fam AS (SELECT DISTINCT src, dst FROM hop), {_KIN} SELECT 'r1' AS rule, count(*) AS firings FROM fam UNION ALL SELECT 'r2', count(*) FROM fam f JOIN r a ON a.x = f.src JOIN r b ON b.x = f.dst")


def _firings_points(spark: SparkSession, sf_dir: str) -> DataFrame:
    base = W.statements(spark, sf_dir, 10)
    done = solve(spark, W.POINTS_TO, Atom("pt", (X, Y)), base, "fixpoint")
    return stats.exact_firings(W.POINTS_TO, {**base, "pt": done.relations["pt"]})


_add("firings_points", _firings_points, f"""WITH RECURSIVE {_HOP.format(m=10)}, {_POINTS}
SELECT 'r1' AS rule, count(*) AS firings FROM stmt WHERE prio = '1-URGENT' UNION ALL
SELECT 'r2', count(*) FROM stmt s JOIN p a ON a.x = s.dst WHERE prio = '2-HIGH' UNION ALL
SELECT 'r3', count(*) FROM stmt s JOIN p a ON a.x = s.dst JOIN p b ON b.x = a.y WHERE prio = '3-MEDIUM' UNION ALL
SELECT 'r4', count(*) FROM stmt s JOIN p a ON a.x = s.src JOIN p b ON b.x = s.dst WHERE prio = '5-LOW'""")  # fmt: skip


def _metrics(bound: bool):
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        """Counts of every method on one job. Waves are deterministic, but order decides demands, so there is no SQL for it."""
        base = W.fam(spark, sf_dir, 20)
        first = W.busiest(base, "fam") if bound else X
        base = {p: stored(df) for p, df in base.items()}

        def counted(method: str) -> tuple:
            m = solve(spark, W.KIN, Atom("kin", (first, Y)), base, method, count_firings=True).metrics
            return method, m.all_firings, m.returns, m.inserts, m.demands, m.space, m.waves

        with ThreadPoolExecutor(min(len(METHODS), spark.sparkContext.defaultParallelism)) as pool:  # an evaluation is one task each
            rows = list(pool.map(counted, METHODS))
        return spark.createDataFrame(rows, "method string, firings long, returns long, table_inserts long, demands long, space_units long, waves long")

    return query


_add("metrics_all_methods", _metrics(False))
_add("metrics_all_methods_bound", _metrics(True))


# ---- orders as questions: each order asks one of three programs, with none, one or both arguments bound ----
_PROGRAMS = {"kin": (W.KIN, "kin"), "points_to": (W.POINTS_TO, "pt"), "closure": (W.CLOSURE, "reach")}
_ASKED = """asked AS (SELECT CASE o_orderstatus WHEN 'F' THEN 'kin' WHEN 'O' THEN 'points_to' ELSE 'closure' END AS program,
  CASE WHEN o_orderkey % 2 = 0 THEN 'b' ELSE 'f' END || CASE WHEN o_custkey % 2 = 0 THEN 'b' ELSE 'f' END AS query, count(*) AS n FROM orders GROUP BY 1, 2)"""


def _ask(program: str, string: str) -> Atom:
    return Atom(_PROGRAMS[program][1], tuple(1 if c == "b" else v for c, v in zip(string, (X, Y), strict=True)))


def _questions(analyse, fields: str, programs: tuple[str, ...] = tuple(_PROGRAMS), strings: tuple[str, ...] = ("bf", "ff", "fb", "bb")):
    """What `analyse(program, query string)` finds (rows of `fields`) for each kind of question that the orders ask, and how many of them ask it.

    The orders are counted by kind first; the analysis of each kind runs in Spark's tasks."""

    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        bound = lambda c: F.when(F.col(c) % 2 == 0, "b").otherwise("f")
        program = F.when(F.col("o_orderstatus") == "F", "kin").when(F.col("o_orderstatus") == "O", "points_to").otherwise("closure")
        kinds = table(spark, sf_dir, "orders").select(program.alias("program"), F.concat(bound("o_orderkey"), bound("o_custkey")).alias("query")).groupBy("program", "query").agg(F.count(F.lit(1)).alias("n"))
        found = F.udtf(_analysis(analyse), returnType=fields)
        name = f"ruleflow_{uuid.uuid4().hex}"
        spark.udtf.register(name, found)
        kinds = kinds.where(F.col("program").isin(*programs) & F.col("query").isin(*strings))
        return spark.sql(f"SELECT k.program, k.query, k.n, f.* FROM {{kinds}} k, LATERAL {name}(k.program, k.query) f", kinds=kinds)

    return query


def _analysis(analyse):
    class Analysis:
        def eval(self, program: str, query: str):
            yield from analyse(program, query)

    return Analysis


def _asked_sql(gold: str, extra: str = "", on: str = "program, query") -> str:
    return f"WITH {_ASKED} SELECT g.*, n FROM ({gold}) g JOIN asked USING ({on}){extra}"


def _patterns(kind: str):
    def analyse(program: str, string: str):
        found = (variant_patterns if kind == "variant" else subsuming_patterns)(_PROGRAMS[program][0], _ask(program, string))
        return [(",".join(sorted(s for _, s in found)),)]

    return _questions(analyse, "patterns string")


_GOLD = {
    "variant": {"kin": "bb,bf bb,bf,ff bb,bf,fb bb", "points_to": "bb,bf bb,bf,ff bb,bf,fb bb,bf", "closure": "bf ff fb,ff bb,bf"},
    "subsuming": {"kin": "bb,bf ff bb,bf,fb bb", "points_to": "bb,bf ff bb,bf,fb bb,bf", "closure": "bf ff fb,ff bb,bf"},
}
for _kind, _gold in _GOLD.items():
    _values = ", ".join(f"('{p}', '{q}', '{s}')" for p, line in _gold.items() for q, s in zip(("bf", "ff", "fb", "bb"), line.split(), strict=True))
    _add(f"patterns_{_kind}", _patterns(_kind), _asked_sql(f"SELECT * FROM (VALUES {_values}) t(program, query, patterns)"))

_add("advisor_table", lambda s, d: stats.advise(s, W.KIN, Atom("kin", (1, Y)), W.fam(s, d, 20)))


def _sizes(program: str, string: str):
    return stats.program_sizes(_PROGRAMS[program][0], _ask(program, string))


_add("program_sizes", lambda s, d: _questions(_sizes, "method string, rules long, hypotheses long, predicates long", ("points_to",), ("bf",))(s, d).drop("program", "query"), f"WITH {_ASKED} SELECT g.*, n FROM ({golds.values('program_sizes')}) g, asked WHERE program = 'points_to' AND query = 'bf'")


def _annotated(kind: str):
    """How many rule copies each query pattern of the running example has."""

    def analyse(program: str, string: str):
        asked = _ask(program, string)
        found = (variant_patterns if kind == "variant" else subsuming_patterns)(W.KIN, asked)
        return [(len(annotate(W.KIN, found)), len(demand_rewrite(W.KIN, asked, kind).rules))]

    return lambda s, d: _questions(analyse, "annotated_rules long, rewritten_rules long", ("kin",))(s, d).drop("program")


_add("annotated_kin_variant", _annotated("variant"), f"WITH {_ASKED} SELECT query, annotated_rules::BIGINT AS annotated_rules, rewritten_rules::BIGINT AS rewritten_rules, n FROM (VALUES ('bf', 4, 8), ('ff', 6, 12), ('fb', 6, 12), ('bb', 2, 4)) t(query, annotated_rules, rewritten_rules) JOIN asked USING (query) WHERE program = 'kin'")
_add("annotated_kin_subsuming", _annotated("subsuming"), f"WITH {_ASKED} SELECT query, annotated_rules::BIGINT AS annotated_rules, rewritten_rules::BIGINT AS rewritten_rules, n FROM (VALUES ('bf', 4, 8), ('ff', 2, 2), ('fb', 6, 12), ('bb', 2, 4)) t(query, annotated_rules, rewritten_rules) JOIN asked USING (query) WHERE program = 'kin'")


def _costs(program: str, string: str):
    """Symbolic time and space of the program for the query pattern, per mode."""
    text = lambda cost: " + ".join(sorted("*".join(map(repr, p)) or "1" for p in cost))
    asked = _ask(program, string)
    return [(mode, text(program_time(_PROGRAMS[program][0], asked, mode)), text(program_space(_PROGRAMS[program][0], asked, mode))) for mode in ("variant", "subsuming")]


_add("cost_table", _questions(_costs, "mode string, time string, space string", ("kin", "points_to")), _asked_sql(golds.values("cost_table")))


def _sweep_methods(spark: SparkSession, program, pred: str, bases, methods, asked: Atom, split: bool) -> DataFrame:
    rows = []
    for base in bases:
        for method in methods:
            done = solve(spark, program, asked, base, method, count_firings=True, split=split)
            m = done.metrics
            rows.append((sum(df.count() for df in base.values()), method, done.answers.count(), m.all_firings, m.returns if method.startswith("tabled") else 0, m.inserts if method.startswith("tabled") else m.space))
    return spark.createDataFrame(rows, "facts long, method string, answers long, firings long, returns long, space_units long")


def _figure_kin(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Both arguments free on worst-case data: fan-out fixed, size growing. Times are firings (bottom-up) and returns (tabled)."""
    bases = [{"fam": generators.worst_case(spark, groups, 2)} for groups in (2, 4, 8, 16)]
    return _sweep_methods(spark, W.KIN, "kin", bases, ("demand_variant", "demand_subsuming", "tabled_variant", "tabled_subsuming"), Atom("kin", (X, Y)), False)


def _figure_points(spark: SparkSession, sf_dir: str) -> DataFrame:
    """First argument bound on worst-case statements, without and with focus."""
    bases = [generators.worst_statements(spark, groups, 3) for groups in (1, 2, 4, 8)]
    return _sweep_methods(spark, W.POINTS_TO, "pt", bases, ("demand_subsuming", "demand_focus", "tabled_subsuming", "tabled_focus"), Atom("pt", (0, Y)), False)


def _ratios(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Formula with measured sizes over counted firings and space, in thousandths, on worst-case data, both arguments free."""
    rows = []
    for groups in (4, 8, 16):
        base = {"fam": generators.worst_case(spark, groups, 2)}
        for mode in ("variant", "subsuming"):
            asked = Atom("kin", (X, Y))
            done = solve(spark, W.KIN, asked, base, f"demand_{mode}", count_firings=True)
            sizes = {**base, "kin": done.relations["kin"]}
            time = stats.ratio(W.KIN, asked, sizes, done.metrics.all_firings, mode)
            space = stats.ratio(W.KIN, asked, sizes, done.metrics.space, mode, "space")
            rows.append((groups * 4, mode, round(1000 * time), round(1000 * space)))
    return spark.createDataFrame(rows, "facts long, mode string, time_permille long, space_permille long")


_add("figure_kin_free", _figure_kin, golds.values("figure_kin_free"))
_add("figure_points_bound", _figure_points, golds.values("figure_points_bound"))
_add("predicted_over_counted", _ratios, golds.values("predicted_over_counted"))


def _criteria(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Answers found with each criterion of cover on six facts; the literal one loses some."""
    fam = spark.createDataFrame([(1, 3), (4, 3), (4, 7), (5, 2), (5, 4), (7, 3)], "c0 long, c1 long")
    rows = [(c, solve(spark, W.KIN, Atom("kin", (2, Y)), {"fam": fam}, "demand_subsuming", criterion=c).answers.count()) for c in ("sound", "literal")]
    return spark.createDataFrame(rows, "criterion string, answers long")


_add("criteria_compared", _criteria, golds.values("criteria_compared"))
_add("kin_early_completion_m20", _kin("tabled_subsuming", 20, True, early_completion=True), _kin_sql(20, True))
_add("kin_inlined_m20", _kin("tabled_subsuming", 20, True, table_all=False), _kin_sql(20, True))
for _s in ("local", "batched"):
    _add(f"kin_free_tabled_{_s}_m20", _kin("tabled_subsuming", 20, False, schedule=_s), _kin_sql(20, False))


def _schedules(program: str, string: str):
    """Subsuming patterns under each schedule of goal-driven evaluation."""
    return [(k, ",".join(sorted(s for _, s in subsuming_patterns(_PROGRAMS[program][0], _ask(program, string), schedule=k)))) for k in ("depth_first", "local", "batched")]


_add("patterns_schedules", lambda s, d: _questions(_schedules, "schedule string, patterns string", ("kin", "points_to"), ("ff",))(s, d).drop("query"), _asked_sql(golds.values("patterns_schedules"), " WHERE query = 'ff'", "program"))


def _covered(program: str, string: str):
    """Hypotheses whose subqueries a more general query covers, which makes subsuming methods grow slower than variant ones."""
    return list(beats_variant(_PROGRAMS[program][0], _ask(program, string)))


_add("covered_subqueries", lambda s, d: _questions(_covered, "rule long, hypothesis long", strings=("ff",))(s, d).drop("query"), _asked_sql(golds.values("covered_subqueries"), " WHERE query = 'ff'", "program"))


def _demand_calls(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Subqueries opened per method, one argument bound: order decides which, so there is no SQL for it."""
    base = W.fam(spark, sf_dir, 20)
    query = Atom("kin", (W.busiest(base, "fam"), Y))
    rows = [(m, solve(spark, W.KIN, query, base, m).metrics.demands) for m in ("demand_variant", "demand_subsuming", "demand_focus")]
    return spark.createDataFrame(rows, "method string, demands long")


_add("demand_calls_kin", _demand_calls)


def _merged(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Two queries folded into one by a rule: pairs, and the pairs that start where they end."""
    program, asked = merge_queries(W.KIN, [Atom("kin", (X, Y)), Atom("kin", (Y, Var("Z")))])
    return solve(spark, program, asked, W.fam(spark, sf_dir, 20), "demand_subsuming").answers.toDF("x", "y", "z")


_add("kin_merged_queries_m20", _merged, f"WITH RECURSIVE {_HOP.format(m=20)}, fam AS (SELECT DISTINCT src, dst FROM hop), {_KIN} SELECT a.x, a.y, b.y AS z FROM r a JOIN r b ON b.x = a.y")

def _sweep(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = []
    for m in (60, 40, 30, 20):
        base = W.fam(spark, sf_dir, m)
        found = solve(spark, W.KIN, Atom("kin", (X, Y)), base, "demand_subsuming").answers
        rows.append(found.agg(F.count(F.lit(1)).alias("kin")).select(F.lit(m).cast("int").alias("m"), "kin"))
    out = rows[0]
    for r in rows[1:]:
        out = out.unionByName(r)
    return out


_add("sweep_sizes", _sweep, " UNION ALL ".join(f"SELECT {m} AS m, count(*) AS kin FROM ({_kin_sql(m, False)})" for m in (60, 40, 30, 20)))
_add("udf_guard", lambda s, d: catalog.guard(table(s, d, "part").select("p_partkey", "p_name"), _digits_by_three, "p_partkey"), "SELECT p_partkey, p_name FROM part WHERE p_partkey % 3 = 0")


def _udtf(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Facts (part, letter of its name) from a table function over every part."""
    catalog.letters_table(spark)
    table(spark, sf_dir, "part").select("p_partkey", "p_name").createOrReplaceTempView("ruleflow_parts")
    return spark.sql("SELECT f.id AS p_partkey, f.letter FROM ruleflow_parts, LATERAL letters_of(p_partkey, p_name) f")


_add("udtf_facts", _udtf, "SELECT p_partkey, unnest(list_distinct(string_split(p_name, ''))) AS letter FROM part")


def _bucketed(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Lines per order and customer from two tables bucketed alike, joined without an exchange."""
    lines = catalog.save_bucketed(table(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("k")), "ruleflow_lines", ["k"], 16)
    orders = catalog.save_bucketed(table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("k"), "o_custkey"), "ruleflow_orders", ["k"], 16)
    return lines.join(orders.hint("merge"), "k").groupBy("o_custkey").agg(F.count(F.lit(1)).alias("n"))


_add("sink_bucketed", _bucketed, "SELECT o_custkey, count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1")
_add("stat_size", lambda s, d: W.fam(s, d, 20)["fam"].agg(F.count(F.lit(1)).alias("size")), f"WITH {_HOP.format(m=20)} SELECT count(*) AS size FROM (SELECT DISTINCT src, dst FROM hop)")
_add("stat_fanout", lambda s, d: stats.fanout(table(s, d, "lineitem"), ["l_partkey"], ["l_suppkey"]), "SELECT max(n) AS fanout FROM (SELECT count(DISTINCT l_partkey) AS n FROM lineitem GROUP BY l_suppkey)")
_add("stat_domain", lambda s, d: stats.domain([table(s, d, "orders").select("o_custkey"), table(s, d, "customer").select("c_custkey")]), "SELECT count(*) AS domain FROM (SELECT o_custkey FROM orders UNION SELECT c_custkey FROM customer)")

# ---- relational operators ------------------------------------------------------------------------
_add("scan_parquet", lambda s, d: table(s, d, "orders").where(F.col("o_totalprice") > 200000).select("o_orderkey", "o_custkey"), "SELECT o_orderkey, o_custkey FROM orders WHERE o_totalprice > 200000")


def _json(spark: SparkSession, sf_dir: str) -> DataFrame:
    """nation written as JSON lines under the shared folder and read back with its schema."""
    nation, path = table(spark, sf_dir, "nation"), f"{shared_folder(spark)}/json-{uuid.uuid4().hex}"
    nation.write.json(path)
    return spark.read.schema(nation.schema).json(path)


_add("src_json", _json, "SELECT n_nationkey, n_name, n_regionkey FROM nation")
_add("project_head", lambda s, d: table(s, d, "customer").select("c_custkey", F.lit("segment").alias("kind"), "c_mktsegment"), "SELECT c_custkey, 'segment' AS kind, c_mktsegment FROM customer")
_add("filter_guard", lambda s, d: table(s, d, "lineitem").where((F.col("l_quantity") > 45) & (F.col("l_linenumber") != 1) & (F.col("l_partkey") > F.col("l_suppkey"))).select("l_orderkey", "l_linenumber", "l_partkey"), "SELECT l_orderkey, l_linenumber, l_partkey FROM lineitem WHERE l_quantity > 45 AND l_linenumber <> 1 AND l_partkey > l_suppkey")


def _joined(strategy: str):
    def query(s: SparkSession, d: str) -> DataFrame:
        lines = table(s, d, "lineitem").select(F.col("l_orderkey").alias("k"), "l_quantity")
        orders = table(s, d, "orders").select(F.col("o_orderkey").alias("k"), "o_orderpriority")
        left, right = (lines, table(s, d, "nation").select(F.col("n_nationkey").cast("long").alias("k"), F.col("n_name").alias("o_orderpriority"))) if strategy == "broadcast" else (lines, orders)
        return ops.equi_join(left, right, ["k"], strategy).groupBy("o_orderpriority").agg(F.count(F.lit(1)).alias("n"), F.sum(F.col("l_quantity").cast("long")).alias("quantity"))

    return query


_JOIN = "SELECT o_orderpriority, count(*) AS n, sum(l_quantity::BIGINT)::BIGINT AS quantity FROM lineitem JOIN {} ON l_orderkey = k GROUP BY 1"
for _s in ("auto", "merge", "hash"):
    _add(f"join_{'equi' if _s == 'auto' else _s}", _joined(_s), _JOIN.format("(SELECT o_orderkey AS k, o_orderpriority FROM orders)"))
_add("join_broadcast", _joined("broadcast"), _JOIN.format("(SELECT n_nationkey AS k, n_name AS o_orderpriority FROM nation)"))
_add("join_salted", lambda s, d: ops.salted_join(table(s, d, "lineitem").select("l_suppkey", "l_linenumber"), table(s, d, "supplier").select(F.col("s_suppkey").alias("l_suppkey"), "s_nationkey"), ["l_suppkey"]).groupBy("s_nationkey").agg(F.count(F.lit(1)).alias("n")), "SELECT s_nationkey, count(*) AS n FROM lineitem JOIN supplier ON l_suppkey = s_suppkey GROUP BY 1")
_add("join_cross", lambda s, d: table(s, d, "region").select("r_regionkey").crossJoin(table(s, d, "nation").select("n_nationkey")), "SELECT r_regionkey, n_nationkey FROM region, nation")
_add(
    "join_range",
    lambda s, d: ops.range_join(table(s, d, "events").select("user_id", F.col("event_id").alias("a"), F.col("ts").alias("t1")), table(s, d, "events").select("user_id", F.col("event_id").alias("b"), F.col("ts").alias("t2")), "user_id", "t1", "t2", 3600).select("a", "b"),
    "SELECT x.event_id AS a, y.event_id AS b FROM events x JOIN events y ON x.user_id = y.user_id AND y.ts > x.ts AND y.ts <= x.ts + INTERVAL 1 HOUR",
)
_add(
    "join_asof",
    lambda s, d: ops.asof_join(table(s, d, "events").where("event_type = 'error'").select("user_id", "ts", "event_id"), table(s, d, "events").where("event_type <> 'error'").select("user_id", "ts", "event_id", F.col("event_id").alias("before")), "user_id", "ts", "before", "event_id").select("event_id", F.coalesce("before", F.lit(-1)).alias("before")),
    "SELECT e.event_id, coalesce((SELECT max(o.event_id) FROM events o WHERE o.user_id = e.user_id AND o.event_type <> 'error' AND o.event_id < e.event_id), -1) AS before FROM events e WHERE event_type = 'error'",
)
_add("join_semi", lambda s, d: table(s, d, "customer").join(table(s, d, "orders"), F.col("c_custkey") == F.col("o_custkey"), "left_semi").select("c_custkey"), "SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)")
_add("join_anti", lambda s, d: table(s, d, "part").join(table(s, d, "lineitem").where("l_quantity > 49"), F.col("p_partkey") == F.col("l_partkey"), "left_anti").select("p_partkey"), "SELECT p_partkey FROM part WHERE NOT EXISTS (SELECT 1 FROM lineitem WHERE l_partkey = p_partkey AND l_quantity > 49)")
_add("join_outer", lambda s, d: table(s, d, "nation").select("n_nationkey").join(table(s, d, "supplier").where("s_acctbal > 5000").select("s_suppkey", F.col("s_nationkey").alias("n_nationkey")), "n_nationkey", "full").na.fill(-1, ["s_suppkey"]), "SELECT n_nationkey, coalesce(s_suppkey, -1) AS s_suppkey FROM nation FULL JOIN (SELECT * FROM supplier WHERE s_acctbal > 5000) ON n_nationkey = s_nationkey")
_add("agg_group", lambda s, d: table(s, d, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n"), F.sum(F.col("l_quantity").cast("long")).alias("quantity"), F.max("l_linenumber").alias("most")), "SELECT l_returnflag, l_linestatus, count(*) AS n, sum(l_quantity::BIGINT)::BIGINT AS quantity, max(l_linenumber) AS most FROM lineitem GROUP BY 1, 2")
_add("agg_distinct", lambda s, d: table(s, d, "lineitem").groupBy("l_returnflag").agg(F.count_distinct("l_partkey").alias("parts"), F.count_distinct("l_suppkey").alias("suppliers")), "SELECT l_returnflag, count(DISTINCT l_partkey) AS parts, count(DISTINCT l_suppkey) AS suppliers FROM lineitem GROUP BY 1")
_ORDERS = lambda s, d: table(s, d, "orders")
for _kind in ("cube", "rollup"):
    _add(f"agg_{_kind}", (lambda k: lambda s, d: getattr(_ORDERS(s, d), k)("o_orderstatus", "o_orderpriority").agg(F.count(F.lit(1)).alias("n")))(_kind), f"SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY {_kind.upper()} (o_orderstatus, o_orderpriority)")
_add("agg_gsets", lambda s, d: _ORDERS(s, d).groupingSets([["o_orderstatus"], ["o_orderpriority"]], "o_orderstatus", "o_orderpriority").agg(F.count(F.lit(1)).alias("n")), "SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority))")
_BY_USER = lambda: Window.partitionBy("user_id").orderBy("event_id")
_add("win_rank", lambda s, d: table(s, d, "orders").select("o_orderkey", F.row_number().over(Window.partitionBy("o_custkey").orderBy("o_orderkey")).cast("long").alias("rn"), F.dense_rank().over(Window.partitionBy("o_custkey").orderBy("o_orderpriority")).cast("long").alias("dr"), F.ntile(4).over(Window.partitionBy("o_custkey").orderBy("o_orderkey")).cast("long").alias("quarter")), "SELECT o_orderkey, row_number() OVER (PARTITION BY o_custkey ORDER BY o_orderkey) AS rn, dense_rank() OVER (PARTITION BY o_custkey ORDER BY o_orderpriority) AS dr, ntile(4) OVER (PARTITION BY o_custkey ORDER BY o_orderkey) AS quarter FROM orders")
_add("win_lag", lambda s, d: table(s, d, "events").select("event_id", F.lag("event_type").over(_BY_USER()).alias("before"), F.lead("event_type").over(_BY_USER()).alias("after")), "SELECT event_id, lag(event_type) OVER w AS before, lead(event_type) OVER w AS after FROM events WINDOW w AS (PARTITION BY user_id ORDER BY event_id)")
_add("win_frame_rows", lambda s, d: table(s, d, "events").select("event_id", F.sum("event_id").over(_BY_USER().rowsBetween(-2, 0)).alias("last3")), "SELECT event_id, sum(event_id) OVER (PARTITION BY user_id ORDER BY event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW)::BIGINT AS last3 FROM events")
_add("win_frame_range", lambda s, d: table(s, d, "events").select("event_id", F.count(F.lit(1)).over(_BY_USER().rangeBetween(-100, 0)).alias("near")), "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY event_id RANGE BETWEEN 100 PRECEDING AND CURRENT ROW) AS near FROM events")
_add("topk", lambda s, d: _ORDERS(s, d).orderBy(F.desc("o_totalprice"), "o_orderkey").limit(20).select("o_orderkey", "o_custkey"), "SELECT o_orderkey, o_custkey FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 20")
_add("topk_group", lambda s, d: ops.top_per_group(_ORDERS(s, d), ["o_orderpriority"], [F.desc("o_totalprice"), F.col("o_orderkey")], 3).select("o_orderpriority", "o_orderkey", F.col("rank").cast("long").alias("rank")), "SELECT o_orderpriority, o_orderkey, rank FROM (SELECT *, row_number() OVER (PARTITION BY o_orderpriority ORDER BY o_totalprice DESC, o_orderkey) AS rank FROM orders) WHERE rank <= 3")
_KEYS = lambda s, d, t, c: table(s, d, t).select(F.col(c).cast("long").alias("k"))
_add("set_union", lambda s, d: _KEYS(s, d, "customer", "c_nationkey").union(_KEYS(s, d, "supplier", "s_nationkey")).distinct(), "SELECT c_nationkey::BIGINT AS k FROM customer UNION SELECT s_nationkey::BIGINT FROM supplier")
_add("set_intersect", lambda s, d: _KEYS(s, d, "orders", "o_custkey").intersect(_KEYS(s, d, "lineitem", "l_partkey")), "SELECT o_custkey AS k FROM orders INTERSECT SELECT l_partkey FROM lineitem")
_add("set_except", lambda s, d: _KEYS(s, d, "customer", "c_custkey").exceptAll(_KEYS(s, d, "orders", "o_custkey").distinct()), "SELECT c_custkey AS k FROM customer EXCEPT SELECT o_custkey FROM orders")
_add("fn_string", lambda s, d: table(s, d, "pages").select("page_id", F.regexp_extract("url", r"^https?://([^/]+)", 1).alias("host"), F.size(F.split("url", "/")).cast("long").alias("parts"), F.upper(F.substring("url", 1, 4)).alias("scheme")), "SELECT page_id, regexp_extract(url, '^https?://([^/]+)', 1) AS host, len(string_split(url, '/')) AS parts, upper(substr(url, 1, 4)) AS scheme FROM pages")
_add("fn_date", lambda s, d: _ORDERS(s, d).groupBy(F.year("o_orderdate").alias("y"), F.month("o_orderdate").alias("m")).agg(F.count(F.lit(1)).alias("n"), F.max(F.datediff(F.last_day("o_orderdate"), "o_orderdate")).alias("left_days")), "SELECT year(o_orderdate)::INT AS y, month(o_orderdate)::INT AS m, count(*) AS n, max(last_day(o_orderdate) - o_orderdate::DATE)::INT AS left_days FROM orders GROUP BY 1, 2")
_add("fn_math", lambda s, d: table(s, d, "part").select("p_partkey", F.expr("p_partkey div 3").alias("parent"), (F.col("p_partkey") % 7).alias("rest"), F.pmod(-F.col("p_partkey"), F.lit(5)).alias("mod5")), "SELECT p_partkey, p_partkey // 3 AS parent, p_partkey % 7 AS rest, ((-p_partkey % 5) + 5) % 5 AS mod5 FROM part")
_add("fn_array", lambda s, d: table(s, d, "documents").select("doc_id", F.explode(F.array_distinct(F.split(F.lower("text"), r"\s+"))).alias("word")).where("word in ('the', 'of', 'la', 'der')"), r"SELECT doc_id, word FROM (SELECT doc_id, unnest(list_distinct(regexp_split_to_array(lower(text), '\s+'))) AS word FROM documents) WHERE word IN ('the', 'of', 'la', 'der')")
_add("fn_json", lambda s, d: table(s, d, "events").groupBy(F.get_json_object("props", "$.k").cast("long").alias("k")).agg(F.count(F.lit(1)).alias("n")), "SELECT (props::JSON ->> '$.k')::BIGINT AS k, count(*) AS n FROM events GROUP BY 1")
_add("fn_map", lambda s, d: table(s, d, "nation").groupBy("n_regionkey").agg(F.map_from_entries(F.sort_array(F.collect_list(F.struct("n_nationkey", "n_name")))).alias("names")).select("n_regionkey", F.cardinality("names").cast("long").alias("n"), F.element_at(F.map_values("names"), 1).alias("first")), "SELECT n_regionkey, count(*) AS n, min_by(n_name, n_nationkey) AS first FROM nation GROUP BY 1")
_EVENTS = lambda s, d: table(s, d, "events")
_START = lambda df: df.withColumn("start", F.unix_timestamp("start"))
_add("win_tumbling", lambda s, d: _START(incremental.windowed_counts(_EVENTS(s, d), "1 hour")), "SELECT epoch(time_bucket(INTERVAL 1 HOUR, ts))::BIGINT AS start, event_type, count(*) AS n FROM events GROUP BY 1, 2")
_add("win_sliding", lambda s, d: _START(incremental.windowed_counts(_EVENTS(s, d), "1 hour", "30 minutes")), "SELECT epoch(b)::BIGINT AS start, event_type, count(*) AS n FROM (SELECT event_type, unnest([time_bucket(INTERVAL 30 MINUTE, ts), time_bucket(INTERVAL 30 MINUTE, ts) - INTERVAL 30 MINUTE]) AS b FROM events) GROUP BY 1, 2")
_add("win_session", lambda s, d: _START(incremental.sessions(_EVENTS(s, d), "2 hours")), """SELECT user_id, floor(epoch(min(ts)))::BIGINT AS start, count(*) AS n FROM (
  SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS session FROM (
    SELECT *, CASE WHEN ts >= lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL 2 HOUR THEN 1 ELSE 0 END AS fresh FROM events)) GROUP BY user_id, session""")  # fmt: skip


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The running example, first argument bound, by subsuming demand with focus."""
    return QUERIES["kin_demand_focus_m20"](spark, sf_dir)
