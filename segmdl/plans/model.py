"""A fitted model as three tables that can be written and read again."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession

META = "corpus string, mode string, n int, beta_q bigint"


@dataclass
class Model:
    mode: str
    order: dict[str, int]
    beta: dict[str, int]
    entropy: DataFrame | None
    lexicon: DataFrame | None

    def save(self, path: str) -> None:
        """entropy and lexicon partitioned by corpus, meta in one file."""
        spark = self.entropy.sparkSession
        self.entropy.write.mode("overwrite").partitionBy("corpus").parquet(f"{path}/entropy")
        self.lexicon.write.mode("overwrite").partitionBy("corpus").parquet(f"{path}/lexicon")
        rows = [(c, self.mode, n, self.beta[c]) for c, n in self.order.items()]
        spark.createDataFrame(rows, META).coalesce(1).write.mode("overwrite").parquet(f"{path}/meta")

    @classmethod
    def load(cls, spark: SparkSession, path: str) -> Model:
        meta = spark.read.parquet(f"{path}/meta").collect()
        mode = meta[0]["mode"] if meta else "sum"
        return cls(mode, {r["corpus"]: r["n"] for r in meta}, {r["corpus"]: r["beta_q"] for r in meta}, spark.read.parquet(f"{path}/entropy"), spark.read.parquet(f"{path}/lexicon"))

    def counts(self, corpus: str) -> dict[str, int]:
        """The lexicon of one corpus on the driver, for broadcasting; its user checks the size."""
        return {r["word"]: r["cnt"] for r in self.lexicon.where(self.lexicon["corpus"] == corpus).select("word", "cnt").collect()}
