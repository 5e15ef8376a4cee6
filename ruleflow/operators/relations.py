"""Stored relations: append-only generations of facts under a shared folder.

A generation is Parquet written once by a wave; lineage ends there, so a lost executor costs a task,
not the history. Facts carry set semantics; NULL never matches, so base facts with a NULL in any
column are left out on binding. Small generations merge when there are many, large ones stay as they are.
"""

from __future__ import annotations

import json
import tempfile
import uuid
from functools import reduce

from py4j.protocol import Py4JError
from pyspark.sql import DataFrame, Observation, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..plans.lang import Program, RuleError, Var

#: Small generations of one relation before they merge (a scan of over 32 folders lists them in a job), rows of one file then,
#: and rows from which a generation is never written again, so that merging writes a fact a bounded number of times.
MOST_GENERATIONS, ROWS_PER_FILE, LARGE_GENERATION = 24, 5_000_000, 1_000_000


def shared_folder(spark: SparkSession) -> str:
    """The session's checkpoint folder; a temporary one of our own only where none is set and everything is local."""
    context = spark.sparkContext
    if context._jsc.sc().getCheckpointDir().isEmpty():
        named = spark.conf.get("spark.checkpoint.dir", None)
        if not named:
            if not context.master.startswith("local[") and context.master != "local":
                raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
            named = tempfile.mkdtemp(prefix="ruleflow-")
        context.setCheckpointDir(named)
    return context._jsc.sc().getCheckpointDir().get()


def forget_at_exit(spark: SparkSession, path: str) -> str:
    """The path, whose files go when the session's driver ends."""
    target = spark._jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark._jsc.hadoopConfiguration()).deleteOnExit(target)
    return path


def is_plain(df: DataFrame) -> bool:
    """Whether df only scans files, filters and projects: then every use reads it from where it lies."""
    waiting = [df._jdf.queryExecution().optimizedPlan()]
    while waiting:
        node = waiting.pop()
        children = node.children()
        if not (node.nodeName() in ("Project", "Filter") or children.isEmpty() and "Relation" in node.nodeName() and node.nodeName() != "LocalRelation"):
            return False
        waiting += [children.apply(i) for i in range(children.size())]
    return True


def stored(df: DataFrame) -> DataFrame:
    """df written under the shared folder and read back; a plain scan of stored files stays as it is."""
    if is_plain(df):
        return df
    path = f"{shared_folder(df.sparkSession)}/base-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(forget_at_exit(df.sparkSession, path))


def columns(arity: int) -> list[str]:
    return [f"c{i}" for i in range(arity)]


def bind(df: DataFrame, cols: list[str] | None = None, is_set: bool = False) -> DataFrame:
    """A base relation: the named columns (all if None) as c0, c1, ...; distinct, without NULL. Types that can't be compared are refused.

    is_set: the rows are known to be distinct, so nothing is shuffled to make them so, and a stored table is read where it lies.
    """
    chosen = df.select(*(cols or df.columns))
    for f in chosen.schema.fields:
        if isinstance(f.dataType, (T.ArrayType, T.MapType, T.StructType)):
            raise RuleError(f"column {f.name} of type {f.dataType.simpleString()} can't be an argument")
    rows = chosen.toDF(*columns(len(chosen.columns))).na.drop()
    return rows if is_set else rows.distinct()


def infer_types(program: Program, base: dict[str, DataFrame]) -> dict[str, list[T.DataType]]:
    """The column types of every predicate, passed from bodies to heads until nothing changes; int widens to bigint, other conflicts are errors."""
    types: dict[str, list] = {p: [f.dataType for f in df.schema.fields] for p, df in base.items()}
    arity = program.arity
    for p in base:
        if p in arity and arity[p] != len(types[p]):
            raise RuleError(f"{p} is used with {arity[p]} arguments and bound to {len(types[p])} columns")

    def constant(v):
        return T.BooleanType() if isinstance(v, bool) else T.LongType() if isinstance(v, int) else T.DoubleType() if isinstance(v, float) else T.StringType()

    def meet(pred: str, i: int, kind) -> bool:
        now = types.setdefault(pred, [None] * arity[pred])[i]
        if kind is None or now == kind:
            return False
        whole = (T.ByteType, T.ShortType, T.IntegerType, T.LongType)
        if now is None:
            types[pred][i] = kind
            return True
        if isinstance(now, whole) and isinstance(kind, whole):
            if pred not in base and isinstance(kind, T.LongType):
                types[pred][i] = kind
                return True
            return False
        raise RuleError(f"argument {i + 1} of {pred} is {now.simpleString()} and {kind.simpleString()}")

    for p in program.derived | {f.pred for f in program.facts}:
        types.setdefault(p, [None] * arity[p])
    for f in program.facts:
        for i, v in enumerate(f.args):
            meet(f.pred, i, constant(v))
    changed = True
    while changed:
        changed = False
        for rule in program.rules:
            of: dict[Var, T.DataType] = {}
            for atom in rule.body:
                for a, kind in zip(atom.args, types.get(atom.pred, [None] * len(atom.args)), strict=True):
                    if isinstance(a, Var) and kind is not None and (a not in of or isinstance(kind, T.LongType)):
                        of[a] = kind
            for i, a in enumerate(rule.head.args):
                changed |= meet(rule.head.pred, i, of.get(a) if isinstance(a, Var) else constant(a))
    for pred, kinds in types.items():
        types[pred] = [k or T.LongType() for k in kinds]
    return types


def observed(seen: Observation) -> dict[str, int] | None:
    """What an observation counted; None where the optimiser dropped the observed node because its input is empty for certain.

    Every other error is raised. Callers that get None look at the written files instead of assuming a count.
    """
    try:
        return seen.get
    except Py4JError as error:
        if "toPyRow" in str(error) and "assertion failed" in str(error):  # the session holds a row without columns
            return None
        raise


class Relation:
    """Generations of one predicate's facts, as folders. `taken`: already joined by rules; `fresh`: what the running wave takes; `waiting`: derived, not yet taken."""

    def __init__(self, spark: SparkSession, pred: str, types: list[T.DataType]):
        self.spark, self.pred = spark, pred
        self.schema = T.StructType([T.StructField(c, k) for c, k in zip(columns(len(types)), types, strict=True)])
        self.taken: list[tuple[int, str]] = []
        self.fresh: list[tuple[int, int, str]] = []
        self.waiting: list[tuple[int, int, str]] = []  # wave, rows, folder
        self.rows = 0
        self.made: list[str] = []  # folders of merged generations
        self._read: dict[tuple[str, ...], DataFrame] = {}

    def _scan(self, folders: list[str]) -> DataFrame | None:
        """All the folders as one scan, however many there are."""
        key = tuple(folders)
        if not key:
            return None
        if key not in self._read:
            if len(self._read) > 8:
                self._read.clear()
            self._read[key] = self.spark.read.schema(self.schema).parquet(*key)
        return self._read[key]

    def known(self) -> DataFrame | None:
        """All facts so far, or None."""
        return self._scan([f for _, f in self.taken] + [f for _, _, f in self.fresh + self.waiting])

    def processed(self) -> DataFrame | None:
        return self._scan([f for _, f in self.taken])

    def facts(self) -> DataFrame:
        out = self.known()
        return self.spark.createDataFrame([], self.schema) if out is None else out

    def put(self, wave: int, rows: int, folder: str) -> None:
        if rows:
            self.waiting.append((wave, rows, folder))
            self.rows += rows

    def take(self, oldest_only: bool) -> DataFrame | None:
        """Waiting facts (of the oldest wave, or all) become the fresh ones."""
        if not self.waiting:
            return None
        first = min(w for w, _, _ in self.waiting)
        self.fresh = [x for x in self.waiting if not oldest_only or x[0] == first]
        self.waiting = [x for x in self.waiting if x not in self.fresh]
        return self._scan([f for _, _, f in self.fresh])

    def give_back(self) -> None:
        """After a wave that failed: what it took waits again, so nothing is lost and what it had stored is only found once more."""
        self.waiting, self.fresh = self.fresh + self.waiting, []

    def settle(self) -> None:
        """After a wave: what it took counts as taken. Of many generations the small ones merge; a large one is left alone."""
        self.taken += [(rows, f) for _, rows, f in self.fresh]
        self.fresh = []
        small = [x for x in self.taken if x[0] < LARGE_GENERATION]
        if len(small) > MOST_GENERATIONS:
            large = [x for x in self.taken if x[0] >= LARGE_GENERATION]
            folder = f"{shared_folder(self.spark)}/merged-{uuid.uuid4().hex}"
            merged = self._scan([f for _, f in small]).repartition(max(1, sum(r for r, _ in small) // ROWS_PER_FILE))
            merged.sortWithinPartitions(*self.schema.names).write.parquet(folder)
            self.taken = [(sum(r for r, _ in small), folder), *large]
            self.made.append(folder)

    def state(self) -> dict:
        return {"rows": self.rows, "taken": self.taken, "waiting": [*self.fresh, *self.waiting]}

    def restore(self, state: dict) -> None:
        self.rows, self.fresh = state["rows"], []
        self.taken, self.waiting = [tuple(x) for x in state["taken"]], [tuple(x) for x in state["waiting"]]


def _rows_in(spark: SparkSession, folder: str, schema: T.StructType) -> int:
    return spark.read.schema(schema).parquet(folder).count()


def write_wave(spark: SparkSession, parts: dict[str, DataFrame], relations: dict[str, Relation]) -> dict[str, tuple[int, str]]:
    """Store what a wave derived, in one job for all predicates of like column types; rows and folder of each."""
    out: dict[str, tuple[int, str]] = {}
    groups: dict[tuple, list[str]] = {}
    for p in sorted(parts):
        kinds = {f.dataType.simpleString() for f in relations[p].schema.fields}
        groups.setdefault(tuple(kinds) if len(kinds) == 1 else (p, "mixed"), []).append(p)
    for preds in groups.values():
        folder, seen = f"{shared_folder(spark)}/wave-{uuid.uuid4().hex}", Observation()
        if len(preds) == 1:
            parts[preds[0]].observe(seen, F.count(F.lit(1)).alias("n")).write.parquet(folder)
            counted = observed(seen)
            out[preds[0]] = (_rows_in(spark, folder, relations[preds[0]].schema) if counted is None else counted["n"], folder)
            continue
        width = max(len(relations[p].schema.fields) for p in preds)
        kind = relations[preds[0]].schema.fields[0].dataType
        padded = [parts[p].select(F.lit(p).alias("tag"), *columns(len(relations[p].schema.fields)), *[F.lit(None).cast(kind).alias(f"c{i}") for i in range(len(relations[p].schema.fields), width)]) for p in preds]
        counters = [F.count(F.when(F.col("tag") == p, F.lit(1))).alias(p) for p in preds]
        reduce(DataFrame.unionByName, padded).observe(seen, *counters).write.partitionBy("tag").parquet(folder)
        counted = observed(seen)
        if counted is None:
            tags = {r["tag"]: r["count"] for r in spark.read.schema(T.StructType([*relations[preds[0]].schema.fields[:1], T.StructField("tag", T.StringType())])).parquet(folder).groupBy("tag").count().collect()}
            counted = {p: tags.get(p, 0) for p in preds}
        out |= {p: (counted[p], f"{folder}/tag={p}") for p in preds if counted[p]}
    return out


class Manifest:
    """The state of an evaluation as one JSON file per step under a folder of its own; a step counts once its file has its final name."""

    def __init__(self, spark: SparkSession, folder: str):
        self.spark, self.folder = spark, folder
        self._path = spark._jvm.org.apache.hadoop.fs.Path
        self.fs = self._path(folder).getFileSystem(spark._jsc.hadoopConfiguration())
        self.fs.mkdirs(self._path(folder))

    def _steps(self) -> list[int]:
        names = [s.getPath().getName() for s in self.fs.listStatus(self._path(self.folder))]
        return sorted(int(n[5:-5]) for n in names if n.startswith("step-") and n.endswith(".json"))

    def save(self, state: dict) -> None:
        steps = self._steps()
        step = (steps[-1] if steps else 0) + 1
        part, final = self._path(f"{self.folder}/part-{uuid.uuid4().hex}"), self._path(f"{self.folder}/step-{step:09d}.json")
        stream = self.fs.create(part, True)
        stream.write(bytearray(json.dumps(state).encode()))
        stream.close()
        if not self.fs.rename(part, final):
            raise RuntimeError(f"could not store {final}")
        for old in steps[:-1]:
            self.fs.delete(self._path(f"{self.folder}/step-{old:09d}.json"), False)

    def load(self) -> dict | None:
        steps = self._steps()
        if not steps:
            return None
        stream = self.fs.open(self._path(f"{self.folder}/step-{steps[-1]:09d}.json"))
        try:
            return json.loads(bytes(stream.readAllBytes()).decode())
        finally:
            stream.close()
