"""The node on which a row lies before the join."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def even(key: Column, nodes: int) -> Column:
    return F.pmod(key, F.lit(nodes)).cast("int")


def skewed(key: Column, nodes: int, share: float) -> Column:
    """About `share` of the rows on node 0, the others dealt over the rest."""
    spot = F.pmod(key * 7919, F.lit(10007))
    rest = (F.pmod(key, F.lit(nodes - 1)) + 1) if nodes > 1 else F.lit(0)
    return F.when(spot < F.lit(share * 10007), F.lit(0)).otherwise(rest).cast("int")


def share_of(sigma: float, nodes: int) -> float:
    """The hot node's share of all rows at skew degree sigma."""
    return 1 / (1 + (nodes - 1) * (1 - sigma))


def input_split(nodes: int) -> Column:
    """The split of the file that a row was read from, as a node (for frames that scan files)."""
    place = F.concat_ws("@", F.col("_metadata.file_path"), F.col("_metadata.file_block_start").cast("string"))
    return F.pmod(F.xxhash64(place), F.lit(nodes)).cast("int")
