"""Parameters of a balanced join."""

from __future__ import annotations

from dataclasses import dataclass


@dataclass(frozen=True)
class Params:
    """nodes: receivers of rows (shuffle partitions). buckets: hash classes of keys, many times the nodes. memory: bytes a node
    can hold at once: buckets of a node are combined into units up to it, each a partition of the join. family, seed: of the bucket hash. weight: rows or bytes. weight_mode: which side's size decides
    (sum, build, probe, or both_caps: a node must stay within the mean of each relation by itself). tuple_bytes: width of a row where bytes
    are not measured. holders: nodes that hold most of a bucket, as many as are told to the driver for each."""

    nodes: int = 8
    buckets: int = 128
    memory: float = 256e6
    family: str = "xx64"
    seed: int = 0
    weight: str = "rows"
    weight_mode: str = "sum"
    tuple_bytes: int = 200
    holders: int = 16
    hint: str = "shuffle_hash"
    #: rows of a placement up to which it is broadcast; beyond, it is joined by shuffle
    broadcast_rows: int = 2_000_000


@dataclass(frozen=True)
class Machine:
    """The cost model's machine and data. Rates in bytes a second, mips in instructions a second."""

    nodes: int = 64
    memory: float = 2e6
    tuple_bytes: int = 200
    rows: int = 1_000_000
    disk: float = 4e6
    network: float = 4e6
    mips: float = 20e6
    path: float = 1000.0
