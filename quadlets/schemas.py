"""Schemas, the six graphlet types and the matrix between induced and non-induced counts."""

from __future__ import annotations

from pyspark.sql import types as T

# The six types in the order of the conversion matrix, their edges over vertices 0..3, and the numbers
# of spanning copies of the row's type in the column's type.
TYPES = ("path", "star", "square", "tailed", "diamond", "k4")
PATTERN_EDGES = {
    "path": ((0, 1), (1, 2), (2, 3)), "star": ((0, 1), (0, 2), (0, 3)), "square": ((0, 1), (1, 2), (2, 3), (0, 3)),
    "tailed": ((0, 1), (0, 2), (1, 2), (0, 3)), "diamond": ((0, 1), (0, 2), (0, 3), (1, 2), (1, 3)),
    "k4": ((0, 1), (0, 2), (0, 3), (1, 2), (1, 3), (2, 3)),
}
SPANNING = (
    (1, 0, 4, 2, 6, 12),
    (0, 1, 0, 1, 2, 4),
    (0, 0, 1, 0, 1, 3),
    (0, 0, 0, 1, 4, 12),
    (0, 0, 0, 0, 1, 6),
    (0, 0, 0, 0, 0, 1),
)
N_EDGES = {t: len(e) for t, e in PATTERN_EDGES.items()}

EDGES = T.StructType([T.StructField("src", T.LongType(), False), T.StructField("dst", T.LongType(), False)])
GRAPHLETS = T.StructType([T.StructField("gtype", T.StringType())] + [T.StructField(c, T.LongType()) for c in "uvwz"])
COUNTS = T.StructType([T.StructField("gtype", T.StringType()), T.StructField("n", T.LongType())])


def inverse_spanning() -> tuple[tuple[int, ...], ...]:
    """The inverse of SPANNING; integers, for the matrix is unit upper triangular."""
    n = len(SPANNING)
    inv = [[int(i == j) for j in range(n)] for i in range(n)]
    for j in range(n):
        for i in range(j - 1, -1, -1):
            inv[i][j] = -sum(SPANNING[i][k] * inv[k][j] for k in range(i + 1, j + 1))
    return tuple(map(tuple, inv))


#: The SQL type of a 6-bit edge mask comes from degrees; see functions.graphlet_type.
PAIRS = ((0, 1), (0, 2), (0, 3), (1, 2), (1, 3), (2, 3))
