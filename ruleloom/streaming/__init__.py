"""Rules and patterns over streams: insert-only maintenance, windows, late rows, stateful patterns."""

from __future__ import annotations

import json
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..lang.ast import Atom, Program, Relation, Rule, Var
from ..lang.parser import parse_program
from ..operators.engine import Options, solve
from ..plans.strata import stratify
from ..sources.scratch import Written, shared_folder


class Maintained:
    """Outputs of a program kept up while facts arrive. Monotone strata start from what is known already; strata with a
    negation are computed again. Facts are only ever added."""

    def __init__(self, spark: SparkSession, program: Program | str, options: Options | None = None):
        self.spark, self.options = spark, options
        self.program = parse_program(program) if isinstance(program, str) else program
        self.inputs: dict[str, list[DataFrame]] = {}
        self.known: dict[str, DataFrame] = {}
        negated: set[str] = set()
        for s in stratify(self.program):
            if any(a.negated or a.relation in negated for r in s.base + s.recursive for a in r.atoms):
                negated |= s.relations
        self.monotone = self.program.derived() - negated

    def add(self, facts: dict[str, DataFrame]) -> dict[str, DataFrame]:
        for name, df in facts.items():
            columns = self.program.relations[name].columns
            self.inputs.setdefault(name, []).append(Written(df.select(*columns).distinct(), name).df)
        now = {}
        for name, parts in self.inputs.items():
            df = parts[0]
            for p in parts[1:]:
                df = df.unionByName(p)
            now[name] = df
        program = self.program.with_rules(self.program.rules)
        for name in self.monotone & set(self.known):
            relation = program.relations[name]
            program.relations[f"known_{name}"] = Relation(f"known_{name}", relation.attributes, "input")
            args = tuple((a, Var(f"v{i}")) for i, a in enumerate(relation.columns))
            program.rules.append(Rule(Atom(name, args), (Atom(f"known_{name}", args),)))
            now[f"known_{name}"] = self.known[name]
        result = solve(self.spark, program, now, self.options, keep=self.monotone)
        self.known = dict(result)
        return {n: self.known[n] for n in self.program.outputs()}


def stream_table(spark: SparkSession, folder: str, schema: str | object) -> DataFrame:
    """A stream of the Parquet files of a folder, one file in a batch."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(folder)


def with_stored(stream: DataFrame, stored: DataFrame, key: str) -> DataFrame:
    """Arriving facts joined with a stored relation; the stream keeps no state."""
    return stream.join(stored, key)


def late_rows(query: StreamingQuery) -> int:
    """Rows that a finished query dropped because they came after the watermark had passed them."""
    return sum(op.get("numRowsDroppedByWatermark", 0) for p in query.recentProgress for op in json.loads(p.json)["stateOperators"])


def run_to_end(df: DataFrame, name: str, mode: str = "append") -> DataFrame:
    """What the query has written when all that is there has been read."""
    return run_counted(df, name, mode)[0]


def run_counted(df: DataFrame, name: str, mode: str = "append") -> tuple[DataFrame, int]:
    """The same with the number of rows that came too late. Nothing is kept in the driver: rows that are appended go to
    files of the shared folder; a complete result is the aggregate's state, which nothing leaves, read where it lies."""
    spark, where = df.sparkSession, f"{shared_folder(df.sparkSession)}/streams/{name}"
    out = df.writeStream.queryName(name).outputMode(mode).option("checkpointLocation", f"{where}/state").trigger(availableNow=True)
    query = (out.format("noop") if mode == "complete" else out.format("parquet").option("path", f"{where}/rows")).start()
    query.awaitTermination()
    if mode != "complete":
        return spark.read.schema(df.schema).parquet(f"{where}/rows"), late_rows(query)
    state = spark.read.format("statestore").load(f"{where}/state")
    held = {f.name: f"value.{f.name}" for f in state.schema["value"].dataType} | {f.name: f"key.{f.name}" for f in state.schema["key"].dataType}
    # counts and sessions have names of their own there
    held |= {"n": held["count"]} | ({"session": held["session_window"]} if "session_window" in held else {})
    return state.select(*[F.col(held[c]).alias(c) for c in df.columns]), late_rows(query)


def windowed_counts(events: DataFrame, window: str = "1 day", slide: str | None = None, late: str = "2 hours") -> DataFrame:
    """Events by window and type; rows later than the watermark are dropped."""
    return events.withWatermark("ts", late).groupBy(F.window("ts", window, slide) if slide else F.window("ts", window), "event_type").agg(F.count(F.lit(1)).alias("n"))


def sessions(events: DataFrame, gap: str = "1 hour", late: str = "2 hours") -> DataFrame:
    return events.withWatermark("ts", late).groupBy(F.session_window("ts", gap).alias("session"), "user_id").agg(F.count(F.lit(1)).alias("n"))


def first_seen(events: DataFrame, late: str = "2 hours") -> DataFrame:
    """Set semantics on a stream: one row for each event_id."""
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def joined(left: DataFrame, right: DataFrame, key: str, within: str = "1 hour", late: str = "2 hours") -> DataFrame:
    """Rows of two streams of one key, the right one up to `within` later."""
    a = left.withWatermark("ts", late).select(F.col(key), F.col("ts").alias("ts_a"), F.col("event_id").alias("id_a"))
    b = right.withWatermark("ts", late).select(F.col(key).alias("_k"), F.col("ts").alias("ts_b"), F.col("event_id").alias("id_b"))
    return a.join(b, F.expr(f"{key} = _k AND ts_b >= ts_a AND ts_b <= ts_a + interval {within}")).drop("_k")


def pattern_stream(events: DataFrame, steps: list[set[str]]) -> DataFrame:
    """(user_id, event_id): events that end the sequence of steps, with how far each user has come as state.

    Rows of a batch are put in order of (ts, event_id); the state is one number, however many events a user has.
    """
    schema = "user_id long, event_id long"

    def advance(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        reached = state.get[0] if state.exists else 0
        rows = pd.concat(list(batches)).sort_values(["ts", "event_id"])
        hits = []
        for kind, event in zip(rows["event_type"], rows["event_id"], strict=True):
            if kind in steps[-1] and reached >= len(steps) - 1:
                hits.append(event)
            for i in range(len(steps) - 2, -1, -1):
                if kind in steps[i] and reached == i:
                    reached = i + 1
        state.update((reached,))
        yield pd.DataFrame({"user_id": [key[0]] * len(hits), "event_id": hits}).astype("int64")

    return events.select("user_id", "event_id", "ts", "event_type").groupBy("user_id").applyInPandasWithState(advance, schema, "reached int", "append", GroupStateTimeout.NoTimeout)
