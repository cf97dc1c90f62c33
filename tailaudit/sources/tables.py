"""The given tables, with their schemas checked, and partitioned sinks."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    if name not in TABLES:
        raise ValueError(f"no table {name}; known: {', '.join(TABLES)}")
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def spread(df: DataFrame) -> DataFrame:
    """A plain scan over all cores if it is read in fewer splits than there are cores; the scan itself otherwise.

    Tokenizing costs far more than moving a text, and a table of few row groups would be tokenized by as few tasks. A
    table that fills the cluster is never shuffled here.
    """
    cores = df.sparkSession.sparkContext.defaultParallelism
    return df.repartition(2 * cores) if df.rdd.getNumPartitions() < cores else df


def validate(df: DataFrame, schema: dict[str, str]) -> DataFrame:
    """The frame itself if it has these columns and types; an error that names the first fault otherwise."""
    have = dict(df.dtypes)
    for name, kind in schema.items():
        if name not in have:
            raise ValueError(f"column {name} is missing")
        if have[name] != kind:
            raise ValueError(f"column {name} is {have[name]}, not {kind}")
    return df


def write_scores(scores: DataFrame, path: str, by: tuple[str, ...] = ("method", "view")) -> None:
    """Scores as Parquet, one folder per method and view, so that reports prune what they do not read."""
    scores.write.mode("overwrite").partitionBy(*by).parquet(path)
