"""Fact relations from folders of files and to them; one file or folder for each relation."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..lang.ast import Program, RuleError


def schema_of(program: Program, name: str) -> str:
    relation = program.relations[name]
    return ", ".join(f"{a} {program.domains[d]}" for a, d in relation.attributes)


def load_facts(spark: SparkSession, program: Program, folder: str, form: str = "parquet", names: set[str] | None = None) -> dict[str, DataFrame]:
    """Inputs of a program: folder/<relation>.<form>. csv has a header, tsv tabs, json a row in each line; nulls are
    refused when the rows are read."""
    if form not in ("parquet", "csv", "tsv", "json"):
        raise RuleError(f"unknown form {form}")
    out = {}
    for relation in program.relations.values():
        if relation.role != "input" or (names and relation.name not in names):
            continue
        path = f"{folder.rstrip('/')}/{relation.name}.{form}"
        reader = spark.read.schema(schema_of(program, relation.name))
        if form in ("csv", "tsv"):
            df = reader.option("header", True).option("sep", "\t" if form == "tsv" else ",").option("mode", "FAILFAST").csv(path)
        else:
            df = reader.parquet(path) if form == "parquet" else reader.option("mode", "FAILFAST").json(path)
        out[relation.name] = df.selectExpr(*[f"if({c} IS NULL, raise_error('null in {relation.name}.{c}'), {c}) as {c}" for c in relation.columns])
    return out


def save(relations: dict[str, DataFrame], folder: str, form: str = "parquet", partition_by: dict[str, str] | None = None) -> None:
    """Relations as folder/<relation>.<form>, hash-partitioned by a key where one is named, so later joins find it."""
    for name, df in relations.items():
        key = (partition_by or {}).get(name)
        out = df.repartition(key) if key else df
        writer = out.write.mode("overwrite")
        path = f"{folder.rstrip('/')}/{name}.{form}"
        if form in ("csv", "tsv"):
            writer.option("header", True).option("sep", "\t" if form == "tsv" else ",").csv(path)
        else:
            getattr(writer, form)(path)


def register(relations: dict[str, DataFrame], prefix: str = "") -> list[str]:
    """Temporary views of the relations, for SQL over results."""
    for name, df in relations.items():
        df.createOrReplaceTempView(f"{prefix}{name}")
    return [f"{prefix}{n}" for n in relations]


def json_field(column: str, name: str, kind: str) -> Column:
    """A field of a column of JSON text; null where the text is no object or has no such field."""
    return F.from_json(F.col(column), f"`{name}` {kind}")[name]
