"""Which place holds a vertex or an edge: arithmetic on the bits of the ids."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def check_power(n: int) -> int:
    if n < 1 or n & (n - 1):
        raise ValueError("the number of places must be a power of two")
    return n


def _col(c: Column | str) -> Column:
    return F.col(c) if isinstance(c, str) else c


def owner(c: Column | str, places: int) -> Column:
    return _col(c).bitwiseAND(F.lit(check_power(places) - 1)).cast("int")


def local_id(c: Column | str, places: int) -> Column:
    return F.shiftright(_col(c), check_power(places).bit_length() - 1)


def global_id(place: Column | str, local: Column | str, places: int) -> Column:
    return F.shiftleft(_col(local).cast("long"), check_power(places).bit_length() - 1).bitwiseOR(_col(place).cast("long"))


@dataclass(frozen=True)
class Placement:
    """Blocks of rows x cols places; a single column or row is one-dimensional."""

    n_rows: int
    n_cols: int

    def __post_init__(self):
        check_power(self.n_rows)
        check_power(self.n_cols)

    @classmethod
    def rows(cls, places: int) -> Placement:
        return cls(places, 1)

    @classmethod
    def cols(cls, places: int) -> Placement:
        return cls(1, places)

    @classmethod
    def blocks(cls, rows: int, cols: int) -> Placement:
        return cls(rows, cols)

    @property
    def places(self) -> int:
        return self.n_rows * self.n_cols

    def part(self, src: Column | str = "src", dst: Column | str = "dst") -> Column:
        return (owner(src, self.n_rows) + self.n_rows * owner(dst, self.n_cols)).cast("int")

    def place(self, edges: DataFrame) -> DataFrame:
        """Edges with their place, one partition for each place, sorted within."""
        marked = edges.withColumn("part", self.part())
        return marked.repartitionById(self.places, F.col("part")).sortWithinPartitions("part", "src", "dst")
