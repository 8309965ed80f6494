"""What to mine, and the form of results."""

from __future__ import annotations

from dataclasses import dataclass
from fractions import Fraction

from pyspark.sql import types as T

RESULT_SCHEMA = T.StructType(
    [
        T.StructField("kind", T.StringType(), False),
        T.StructField("lhs", T.ArrayType(T.StringType(), False), False),
        T.StructField("rhs", T.StringType(), True),
        T.StructField("lhs_size", T.IntegerType(), False),
        T.StructField("viol_pairs", T.DecimalType(38, 0), False),
        T.StructField("error", T.DoubleType(), False),
    ]
)


def fraction(e: float | str | Fraction) -> Fraction:
    """An exact threshold: 0.01 means one hundredth, not its nearest double."""
    return e if isinstance(e, Fraction) else Fraction(str(e))


def holds(viol: int, total: int, e_max: Fraction) -> bool:
    """viol / total <= e_max in whole numbers; without pairs everything holds."""
    return viol * e_max.denominator <= e_max.numerator * total


@dataclass(frozen=True)
class MineSpec:
    """e_afd, e_aucc: thresholds; sample_size 0 estimates nothing; boost: growth of samples in sub-spaces.

    Relations of fewer rows than ``sample_from`` are searched by exact counts, many in one job: there a sample's job takes
    longer than the counts that it saves.  The result is the same either way.

    Guards: ``time_limit`` (seconds), ``max_lhs`` and ``max_results`` end a run early, and the report then says
    ``complete=False`` (``max_lhs`` bounds the attributes of a left-hand side).
    """

    e_afd: Fraction = Fraction(1, 100)
    e_aucc: Fraction = Fraction(1, 100)
    kinds: frozenset[str] = frozenset({"afd", "aucc"})
    sample_size: int = 1000
    sample_from: int = 2_000_000
    boost: int = 2
    focus: bool = True
    parallel: bool = True
    seed: int = 1
    allow_empty_lhs: bool = False
    null_equal: bool = True
    max_lhs: int | None = None
    time_limit: float | None = None
    max_results: int | None = None
    cache_sets: int = 32

    @staticmethod
    def of(e_max: float | str | Fraction = "0.01", **more) -> MineSpec:
        e = fraction(e_max)
        given = {"e_afd": e, "e_aucc": e} | {k: fraction(v) if k in ("e_afd", "e_aucc") else v for k, v in more.items()}
        if "kinds" in given:
            given["kinds"] = frozenset(given["kinds"])
        spec = MineSpec(**given)
        spec.validate()
        return spec

    def validate(self) -> None:
        if not (0 <= self.e_afd <= 1 and 0 <= self.e_aucc <= 1):
            raise ValueError("thresholds lie between 0 and 1")
        if not self.kinds or self.kinds - {"afd", "aucc"}:
            raise ValueError("kinds are afd and aucc")
        if self.sample_size < 0 or self.boost < 1:
            raise ValueError("sample_size is 0 or more, boost 1 or more")
        if self.max_lhs is not None and self.max_lhs < 1:
            raise ValueError("max_lhs is 1 or more")

    def threshold(self, kind: str) -> Fraction:
        return self.e_aucc if kind == "aucc" else self.e_afd


@dataclass(frozen=True, order=True)
class Dependency:
    """rhs -1: a unique column combination."""

    kind: str
    rhs: int
    lhs: int
    viol: int = 0
