"""Partition states, the iterative model, and the account of its rounds.

A state is a set of DataFrames; a round reads the last one and writes the next, so a lost executor costs at most the
round in hand, and plans never grow. What the driver sees of a round are sizes of parts and counts.
"""

from __future__ import annotations

from collections.abc import Iterator, Sequence
from dataclasses import dataclass, field, replace
from itertools import count

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from partflow.functions.hashing import capacity, eps_ppm


@dataclass(frozen=True)
class PartitionState:
    """``kind`` is 'edges' (vertex-cut; assign: u, v, part) or 'vertices' (edge-cut; assign: v, part, is_start).

    ``store``, if the state is at rest in one, is what increments read; ``change`` is what the last batch reassigned.
    """

    kind: str
    edges: DataFrame
    assign: DataFrame
    k: int
    ppm: int
    log: tuple = ()
    store: object = None
    change: DataFrame | None = None
    account: dict = field(default_factory=dict)

    @property
    def key(self) -> list[str]:
        return ["u", "v"] if self.kind == "edges" else ["v"]

    def cap(self) -> int:
        return capacity(self.assign.count(), self.k, self.ppm)

    def sizes(self) -> dict[int, int]:
        got = {r["part"]: r["n"] for r in self.assign.where("part IS NOT NULL").groupBy("part").agg(F.count("*").alias("n")).collect()}
        return {p: got.get(p, 0) for p in range(1, self.k + 1)}

    def with_log(self, log: list) -> PartitionState:
        return replace(self, log=tuple(log))


class Rounds(Sequence):
    """Rounds of a run as an array, a row each: runs of one vertex a round have as many as vertices. One that is read becomes a dict."""

    def __init__(self, names: tuple, rows) -> None:
        self.names, self.rows = names, rows

    def __len__(self) -> int:
        return len(self.rows)

    def __getitem__(self, i: int) -> dict:
        i = range(len(self))[i]
        return {"round": i + 1, **dict(zip(self.names, self.rows[i].tolist(), strict=True))}

    def __eq__(self, other) -> bool:
        return len(self) == len(other) and all(a == b for a, b in zip(self, other, strict=True))


@dataclass
class Accounting:
    """What each round did: rows looked at, rows assigned, random restarts."""

    rounds: Sequence[dict] = field(default_factory=list)

    def add(self, **numbers: int) -> None:
        self.rounds.append({"round": len(self.rounds) + 1, **numbers})

    def total(self, name: str) -> int:
        return sum(r.get(name, 0) for r in self.rounds)

    def kept(self) -> Sequence[dict]:
        return self.rounds if isinstance(self.rounds, Rounds) else tuple(self.rounds)


@dataclass(frozen=True)
class Region:
    """What a run may assign, and all that it has to know of the rest.

    ``free``: the elements, (u, v) or (v). ``near``: what is kept around them: for edges the cover (v, part, cnt) of
    their ends; for vertices the weight of assigned neighbours (v, part, nbr_w). ``links``: arcs (src, dst) among free
    vertices. ``size``: of each part. ``totals``: edges and vertices of the whole graph.
    """

    free: DataFrame
    near: DataFrame
    links: DataFrame | None
    size: dict[int, int]
    k: int
    cap: int
    n: int
    totals: tuple[int, int] = (0, 0)


class IterativePartitioner:
    """A partitioner that changes its status by rounds until nothing is free: a scope, and an update of what it names.

    ``begin`` makes the first status of a region. ``scope`` names the part of it that the next round looks at, ``update``
    assigns there and returns the next status, ``done`` tells when nothing is left, ``result`` gives the assignment of
    the region and the account. A batch run is a run on the region of everything; an incremental one resumes the same
    rounds on the region that a batch of updates has reset.
    """

    kind = ""

    def begin(self, region: Region):
        raise NotImplementedError

    def scope(self, status):
        raise NotImplementedError

    def update(self, status, scope):
        raise NotImplementedError

    def done(self, status) -> bool:
        raise NotImplementedError

    def result(self, status) -> tuple[DataFrame, Accounting]:
        raise NotImplementedError

    def run(self, region: Region, max_rounds: int | None = None) -> tuple[DataFrame, Accounting]:
        status = self.begin(region)
        for _ in turns(max_rounds):
            if self.done(status):
                break
            status = self.update(status, self.scope(status))
        return self.result(status)


def turns(most: int | None = None) -> Iterator[int]:
    """Numbers of rounds from 1, for a loop that leaves when nothing is left. A loop still going after ``most`` fails."""
    for number in count(1):
        yield number
        if number == most:
            raise RuntimeError(f"work is left after {most} rounds")


def ppm_of(eps: float) -> int:
    return eps_ppm(eps)


def small(spark, rows: list[tuple], schema: str) -> DataFrame:
    """A DataFrame of one row a part or so, for a broadcast whose size is bounded by the number of parts."""
    return F.broadcast(spark.createDataFrame(rows, schema))


def held(assign: DataFrame, k: int) -> dict[int, int]:
    """Size of every part, empty ones too: one row a part reaches the driver."""
    got = {r["part"]: r["n"] for r in assign.groupBy("part").agg(F.count("*").alias("n")).collect()}
    return {p: got.get(p, 0) for p in range(1, k + 1)}
