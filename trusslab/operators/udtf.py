"""A table function for the pairs of a basket."""

from __future__ import annotations

from pyspark.sql.functions import udtf
from pyspark.sql.types import LongType, StructField, StructType


@udtf(returnType=StructType([StructField("src", LongType()), StructField("dst", LongType())]))
class EdgePairs:
    """All i < j pairs of the different members of an array; for small baskets. The built-in join within baskets is the default."""

    def eval(self, members):
        found = sorted({m for m in members or () if m is not None})
        for i, a in enumerate(found):
            for b in found[i + 1 :]:
                yield a, b
