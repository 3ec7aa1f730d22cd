"""Small worked inputs."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from noisyseq.functions import compat

# A five-symbol matrix in hundredths (rows true, columns observed) and four sequences.
HUNDREDTHS = ((90, 10, 0, 0, 0), (5, 80, 5, 10, 0), (5, 0, 70, 15, 10), (0, 10, 10, 75, 5), (0, 0, 15, 0, 85))
SEQUENCES = ((1, 2, 3, 1), (4, 2, 1), (3, 4, 2, 1), (2, 2))


def matrix(spark: SparkSession) -> DataFrame:
    return compat.from_rows(spark, [[x / 100 for x in row] for row in HUNDREDTHS])


def entries() -> dict[tuple[int, int], float]:
    return {(t, o): x / 100 for t, row in enumerate(HUNDREDTHS, 1) for o, x in enumerate(row, 1) if x}


def units() -> dict[tuple[int, int], int]:
    return {(t, o): x for t, row in enumerate(HUNDREDTHS, 1) for o, x in enumerate(row, 1) if x}


def sequences(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame([(i, list(s), len(s)) for i, s in enumerate(SEQUENCES, 1)], "sid long, syms array<int>, len int")
