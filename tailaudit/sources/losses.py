"""Per-token losses from outside models: checked readers and a Python data source for log-probability dumps."""

from __future__ import annotations

import json

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from tailaudit.functions.loss import micro

CONTRACT = {"piece_id": "bigint", "pos": "int", "tok": "string", "logprob": "double"}


def guard(dump: DataFrame) -> DataFrame:
    """Gray-box access only: token, place and log-probability may pass; anything else (labels, gradients) is refused."""
    extra = [c for c in dump.columns if c not in CONTRACT]
    if extra:
        raise ValueError(f"only {', '.join(CONTRACT)} may reach a scorer, not {', '.join(extra)}")
    from .tables import validate

    return validate(dump, CONTRACT)


def read_losses(spark: SparkSession, path: str, fmt: str = "parquet") -> DataFrame:
    """piece_id, pos, tok, nll, nll_u of a dump in Parquet, JSON lines or CSV."""
    schema = ", ".join(f"{c} {t}" for c, t in CONTRACT.items())
    reader = spark.read.schema(schema)
    frame = reader.csv(path, header=True) if fmt == "csv" else reader.json(path) if fmt == "json" else spark.read.parquet(path)
    return scored(guard(frame))


def scored(dump: DataFrame) -> DataFrame:
    """piece_id, pos, tok, nll, nll_u of a checked dump."""
    return dump.select("piece_id", "pos", "tok", (-F.col("logprob")).alias("nll"), micro(-F.col("logprob")).alias("nll_u"))


def read_forward_passes(spark: SparkSession, path: str) -> DataFrame:
    """The contract's rows from JSON lines {piece_id, tokens: [{tok, logprob}, ...]}, split and read by Spark."""
    rows = spark.read.schema("piece_id bigint, tokens array<struct<tok:string,logprob:double>>").json(path)
    return rows.select("piece_id", F.posexplode("tokens").alias("pos", "t")).select("piece_id", "pos", "t.tok", "t.logprob")


class _Part(InputPartition):
    def __init__(self, number: int, of: int):
        super().__init__(number)
        self.number, self.of = number, of


class _Reader(DataSourceReader):
    def __init__(self, options: dict):
        self.rows = json.loads(options.get("rows", "[]"))
        self.n = int(options.get("partitions", "2"))

    def partitions(self):
        return [_Part(i, self.n) for i in range(self.n)]

    def read(self, partition):
        for at, row in enumerate(self.rows):
            if at % partition.of == partition.number:
                for pos, (tok, logprob) in enumerate(row["tokens"]):
                    yield int(row["piece_id"]), pos, tok, float(logprob)


class TeacherForced(DataSource):
    """spark.read.format("teacher_forced"): forward-pass log-probabilities that a model server returned as JSON."""

    @classmethod
    def name(cls) -> str:
        return "teacher_forced"

    def schema(self) -> str:
        return ", ".join(f"{c} {t}" for c, t in CONTRACT.items())

    def reader(self, schema) -> DataSourceReader:
        return _Reader(self.options)
