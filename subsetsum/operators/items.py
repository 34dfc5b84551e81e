"""What an item is: the columns of its key and the expression of its weight."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions.numbers import alpha, priority


@dataclass(frozen=True)
class ItemSpec:
    """``keys`` name the item (they break ties and seed its number); ``weight`` is a SQL expression."""

    keys: tuple[str, ...]
    weight: str
    text: tuple[str, ...] = field(default=())  # SQL of the key's parts as hashed; the keys themselves if empty

    @property
    def hashed(self) -> list[Column]:
        return [F.expr(x) for x in (self.text or self.keys)]


#: Whole numbers beyond 64 bits.
WIDE = "decimal(38,0)"


def wide(w: Column, kind: T.DataType) -> Column:
    """Whole weights for sums that may pass 64 bits."""
    return w.cast(WIDE) if isinstance(kind, T.IntegralType) else w


def _problem(spec: ItemSpec, signed: bool = False) -> Column:
    """Why a row cannot be an item; null if it can."""
    w = F.expr(spec.weight)
    missing = w.isNull()
    for part in spec.hashed:
        missing = missing | part.isNull()
    value = w.cast("double")
    wrong = F.isnan(value) | (F.abs(value) == F.lit(float("inf")))
    if not signed:
        wrong = wrong | (value < 0)
    return F.when(missing, F.lit("null weight or key")).when(wrong, F.lit("weight out of range"))


def guarded_weight(spec: ItemSpec, signed: bool = False) -> Column:
    """The weight, or an error; a filter on it cannot drop a bad row unseen."""
    problem = _problem(spec, signed)
    return F.when(problem.isNotNull(), F.raise_error(problem)).otherwise(F.expr(spec.weight))


def with_alpha(df: DataFrame, spec: ItemSpec, seed: str | int = "s1", mode: str = "md5") -> DataFrame:
    """Add ``alpha``; a null key part is an error, as it would share its number with other keys."""
    missing = F.lit(False)
    for part in spec.hashed:
        missing = missing | part.isNull()
    number = F.when(missing, F.raise_error(F.lit("null weight or key"))).otherwise(alpha(spec.hashed, seed, mode))
    return df.withColumn("alpha", number.cast("double"))


def with_priority(df: DataFrame, spec: ItemSpec, seed: str | int = "s1", mode: str = "md5", signed: bool = False) -> DataFrame:
    """Add ``w`` and ``q``: the weight once, and the priority; a projection that Catalyst keeps native.

    A null, NaN, infinite or (unless ``signed``) negative weight or a null key part is an error, raised where
    the row is weighed: no estimate is made of such rows.  :func:`validated` drops nulls beforehand on request.
    """
    weighed = df.withColumn("w", guarded_weight(spec, signed))
    return weighed.withColumn("q", priority("w", alpha(spec.hashed, seed, mode)))


def validated(df: DataFrame, spec: ItemSpec, signed: bool = False, nulls: str = "error") -> DataFrame:
    """Guard weights and keys row by row: no NaN, infinite or (unless ``signed``) negative weight.

    A null weight or key part is an error, or its row goes with ``nulls='drop'``.
    """
    if nulls == "drop":
        df = df.where(F.expr(spec.weight).isNotNull())
        for part in spec.hashed:
            df = df.where(part.isNotNull())
    problem = _problem(spec, signed)
    return df.where(F.when(problem.isNotNull(), F.raise_error(problem)).otherwise(F.lit(True)).cast("boolean"))


def duplicate_keys(df: DataFrame, spec: ItemSpec) -> DataFrame:
    """Keys that occur more than once (one shuffle, on request)."""
    parts = [p.alias(f"key{i}") for i, p in enumerate(spec.hashed)]
    names = [f"key{i}" for i in range(len(parts))]
    return df.select(*parts).groupBy(*names).agg(F.count(F.lit(1)).alias("times")).where("times > 1")
