"""What a run measured."""

from __future__ import annotations

from dataclasses import asdict, dataclass, field

from pyspark.sql import DataFrame, SparkSession


@dataclass
class Report:
    """calculations: candidates whose error was computed exactly; pairs_requested, memo_hits and spark_jobs tell how they were served."""

    algorithm: str = ""
    rows: int = 0
    columns: int = 0
    e_afd: float = 0.0
    e_aucc: float = 0.0
    sample_size: int = 0
    n_deps: int = 0
    n_aucc: int = 0
    n_afd: int = 0
    seconds: float = 0.0
    calculations: int = 0
    pairs_requested: int = 0
    memo_hits: int = 0
    spark_jobs: int = 0
    estimates: int = 0
    exhaustive: int = 0
    samples: int = 0
    redraws: int = 0
    max_depth: int = 0
    calc_lower_bound: int = 0
    cached_bytes: int = 0
    complete: bool = True
    phases: dict[str, float] = field(default_factory=dict)

    def frame(self, spark: SparkSession) -> DataFrame:
        """One row for each measure."""
        flat = asdict(self)
        phases = flat.pop("phases")
        rows = [(k, str(v)) for k, v in flat.items()] + [(f"phase_{k}", f"{v:.3f}") for k, v in phases.items()]
        return spark.createDataFrame(rows, "measure string, value string")
