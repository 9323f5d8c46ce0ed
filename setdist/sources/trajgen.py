"""A seeded source of paths: random walks, or shortest paths on a street grid, in a square."""

from __future__ import annotations

from itertools import chain

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

SIDE, LENGTH = 10_000.0, 2_000.0
#: Paths of a batch that `along` gives.
AT_ONCE = 64


def path(number: int, points: int, seed: int = 0, kind: str = "road", step: float = 100.0, length: float = LENGTH) -> np.ndarray:
    """`points` places at even distances along a path of `length` that starts in the square. The same
    number and seed give the same path in any resolution."""
    pick = np.random.default_rng([seed, number])
    start = pick.uniform(length, SIDE - length, 2) if SIDE > 2 * length else pick.uniform(0, SIDE, 2)
    if kind == "road":
        start = np.round(start / step) * step
        legs = int(np.ceil(length / step))
        east = pick.random(legs) < pick.uniform(0.2, 0.8)
        sign = pick.choice([-1.0, 1.0], 2)
        turns = np.where(east[:, None], [step * sign[0], 0.0], [0.0, step * sign[1]])
    elif kind == "walk":
        legs = 100
        angle = np.cumsum(pick.normal(0, 0.4, legs)) + pick.uniform(0, 2 * np.pi)
        turns = np.stack([np.cos(angle), np.sin(angle)], 1) * length / legs
    else:
        raise ValueError("kind must be road or walk")
    corners = np.vstack([start, start + np.cumsum(turns, 0)])
    along = np.concatenate([[0.0], np.cumsum(np.linalg.norm(np.diff(corners, axis=0), axis=1))])
    at = np.linspace(0, min(length, along[-1]), points)
    return np.stack([np.interp(at, along, corners[:, i]) for i in range(2)], 1)


class _Part(InputPartition):
    def __init__(self, first: int, last: int):
        super().__init__((first, last))
        self.first, self.last = first, last


class _Reader(DataSourceReader):
    def __init__(self, options):
        self.sets, self.points = int(options.get("sets", "10")), int(options.get("points", "400"))
        self.seed, self.kind = int(options.get("seed", "0")), options.get("kind", "road")

    def partitions(self):
        return [_Part(k, min(k + 64, self.sets)) for k in range(0, self.sets, 64)]

    def read(self, part):
        for number in range(part.first, part.last):
            for i, (x, y) in enumerate(path(number, self.points, self.seed, self.kind).tolist()):
                yield number, i, x, y


class Trajgen(DataSource):
    """spark.read.format("trajgen").option("sets", n).option("points", m).option("seed", s).load()"""

    @classmethod
    def name(cls):
        return "trajgen"

    def schema(self):
        return "set_id long, pt_id long, c0 double, c1 double"

    def reader(self, schema):
        return _Reader(self.options)


def trajgen(spark: SparkSession, sets: int = 10, points: int = 400, seed: int = 0, kind: str = "road") -> DataFrame:
    from setdist.runtime import ship_package

    ship_package(spark)
    spark.dataSource.register(Trajgen)
    return spark.read.format("trajgen").option("sets", sets).option("points", points).option("seed", seed).option("kind", kind).load()


def along(points: DataFrame, size: int) -> DataFrame:
    """The path through all points of each set, by c0 and id, as `size` places at even distances along it (pt_id: 0 on).
    Rows are dealt by set and sorted, and a task goes through them; it holds a set, whose size is checked first."""
    from setdist.operators.pairwise import check_sizes
    from setdist.runtime import ship_package
    from setdist.sources.points import coords, dims

    ship_package(points.sparkSession)
    check_sizes(points)
    names = coords(dims(points))

    def place(corners: np.ndarray) -> list[np.ndarray]:
        so_far = np.concatenate([[0.0], np.cumsum(np.linalg.norm(np.diff(corners, axis=0), axis=1))])
        at = np.linspace(0, so_far[-1], size)
        return [np.interp(at, so_far, corners[:, i]) for i in range(len(names))]

    def places(batches):
        """Rows come in the order of the sets and their corners; the last set of a batch may go on in the next."""
        held: list = []
        for batch in chain(batches, [None]):
            held = held if batch is None else [*held, batch]
            if not held or (batch is not None and not batch.num_rows):
                continue
            rows = pa.Table.from_batches(held).combine_chunks()
            ids, corners = rows.column(0).combine_chunks(), np.stack([rows.column(c).to_numpy() for c in names], 1)
            ends = pc.run_end_encode(ids).run_ends.to_pylist()
            done = ends if batch is None else ends[:-1]
            starts = [0, *ends[:-1]]
            for k in range(0, len(done), AT_ONCE):
                some = list(zip(starts[k : k + AT_ONCE], done[k : k + AT_ONCE], strict=False))
                made = [place(corners[a:b]) for a, b in some]
                keys = ids.take(pa.array(np.repeat([a for a, _ in some], size)))
                columns = [pa.array(np.concatenate([m[i] for m in made])) for i in range(len(names))]
                yield pa.RecordBatch.from_arrays([keys, pa.array(np.tile(np.arange(size), len(some))), *columns], names=["set_id", "pt_id", *names])
            held = [] if batch is None else rows.slice(starts[-1]).to_batches()

    key = points.schema["set_id"].dataType.simpleString()
    dealt = points.select("set_id", "pt_id", *names).repartition("set_id").sortWithinPartitions("set_id", "c0", "pt_id").select("set_id", *names)
    return dealt.mapInArrow(places, f"set_id {key}, pt_id long, {', '.join(f'{c} double' for c in names)}")
