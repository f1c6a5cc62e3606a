"""Near duplicates among embeddings: every pair is compared or ruled out by a bound, cell by cell around pivots; components of the exact cosines."""

import math

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from blockpar.llm.common import drop_written, mixed, written
from blockpar.llm.components import HOT, buckets, components

#: Vectors are linked from this cosine on.
THRESHOLD = 0.95
#: Cells that the vectors are spread over, as long as a cell has HOT members at least; and members of a cell at most.
CELLS, MOST = 16, 65_536
#: Visitors of a cell that one task compares with its members, as a multiple of them. The members go to each of these tasks.
VISITORS = 4
#: Vectors that are compared with a cell at once, and that are placed at once.
BLOCK, PLACED = 256, 1024


def unit(column: pa.Array):
    """(row numbers, unit vectors) for each length of vector that occurs. Null, empty and zero vectors and those with null, NaN or infinity are left out."""
    lens = np.asarray(pc.fill_null(pc.list_value_length(column), 0), dtype=np.int64)
    for d in np.unique(lens[lens > 0]).tolist():
        rows = np.flatnonzero(lens == d)
        flat = np.asarray(column.take(pa.array(rows)).flatten().cast(pa.float64()).to_numpy(zero_copy_only=False), dtype=np.float64)
        x = flat.reshape(-1, d)
        with np.errstate(invalid="ignore", over="ignore", divide="ignore"):
            norm = np.sqrt((x * x).sum(axis=1))
            ok = np.isfinite(norm) & (norm > 0)
            yield rows[ok], x[ok] / norm[ok, None]


class Cells:
    """Which cells a vector goes to: home to the nearest pivot of its length, and as a visitor wherever a near vector may be at home.

    A vector y at home in j is no nearer to any pivot i than to j. If x, at home in i, lies within `reach` of y, then
    x.(i - j) <= reach * |i - j|; other cells cannot hold a near vector. Of two cells one visits the other, by the parity of their numbers.
    A cell of more than `most` members is cut into shares, and each share visits the later ones.
    """

    def __init__(self, pivots: dict[int, np.ndarray], threshold: float, most: int):
        self.pivots, self.reach, self.most = pivots, math.sqrt(max(0.0, 2 - 2 * threshold)) + 1e-6, most
        self.members: dict[tuple[int, int], int] = {}
        self.visitors: dict[tuple[int, int], int] = {}

    def places(self, x: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Unit vectors of one length -> (home of each, numbers of visiting rows, the cells they visit)"""
        pivots = self.pivots.get(x.shape[1])
        if pivots is None or len(pivots) < 2:
            return np.zeros(len(x), dtype=np.int64), np.zeros(0, dtype=np.int64), np.zeros(0, dtype=np.int64)
        to = x @ pivots.T
        home = to.argmax(axis=1)
        between = np.sqrt(np.maximum(0, 2 - 2 * pivots @ pivots.T))[home]
        cell = np.arange(len(pivots))
        goes = ((home[:, None] + cell) % 2 == 1) == (home[:, None] < cell)
        goes &= (cell != home[:, None]) & (to.max(axis=1)[:, None] - to <= self.reach * between + 1e-6)
        return home, *np.nonzero(goes)

    def shares(self, d: int, cell: np.ndarray) -> np.ndarray:
        return np.array([-(-self.members.get((d, c), 0) // self.most) for c in cell.tolist()], dtype=np.int64)

    def tasks(self, d: int, cell: np.ndarray) -> np.ndarray:
        return np.array([max(1, -(-(self.visitors.get((d, c), 0) + self.members.get((d, c), 0)) // (VISITORS * self.most))) for c in cell.tolist()], dtype=np.int64)


def repeated(times: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(number, turn): each number as often as it says, with its turns from 0 on."""
    which = np.repeat(np.arange(len(times)), times)
    return which, np.arange(len(which)) - np.repeat(np.cumsum(times) - times, times)


def counted(one: DataFrame, cells: Cells) -> None:
    """Counts the members and visitors of each cell."""
    held = one.sparkSession.sparkContext.broadcast(cells)

    def count(batches):
        for b in batches:
            for _, x in unit(b.column(0)):
                for a in range(0, len(x), PLACED):
                    home, _, cell = held.value.places(x[a : a + PLACED])
                    for visits, at in ((False, home), (True, cell)):
                        c, n = np.unique(at, return_counts=True)
                        yield pa.RecordBatch.from_arrays([pa.array(np.full(len(c), x.shape[1])), pa.array(c), pa.array(n), pa.array(np.full(len(c), visits))], ["d", "cell", "n", "visits"])

    found = one.select("v").mapInArrow(count, "d bigint, cell bigint, n bigint, visits boolean")
    for d, cell, visits, n in found.groupBy("d", "cell", "visits").agg(F.sum("n")).collect():
        (cells.visitors if visits else cells.members)[d, cell] = n


def placed(one: DataFrame, cells: Cells) -> DataFrame:
    """one (k, v1, v) -> (bucket, part, visits, k, v): each vector in every task that compares it. A bucket is a share of a cell, a part some of its visitors."""
    held, kind = one.sparkSession.sparkContext.broadcast(cells), dict(one.dtypes)["k"]

    def place(batches):
        cells = held.value
        for b in batches:
            raw, spread = b.column(2), mixed(np.asarray(b.column(1)).view(np.uint64))
            for rows, x in unit(raw):
                d = x.shape[1]
                for a in range(0, len(x), PLACED):
                    some = rows[a : a + PLACED]
                    home, who, cell = cells.places(x[a : a + PLACED])
                    h = (spread[some] >> np.uint64(1)).astype(np.int64)
                    cuts = cells.shares(d, home)
                    mine, to = h % cuts, h // cuts
                    at, turn = repeated(cells.tasks(d, home))
                    out = [(at, home[at], mine[at], turn, np.zeros(len(at), dtype=bool))]
                    at, turn = repeated(cuts - mine - 1)  # the later shares of its own cell
                    out.append((at, home[at], mine[at] + 1 + turn, to[at] % cells.tasks(d, home[at]), np.ones(len(at), dtype=bool)))
                    at, turn = repeated(cells.shares(d, cell))  # all shares of the cells that it visits
                    who, cell = who[at], cell[at]
                    out.append((who, cell, turn, to[who] % cells.tasks(d, cell), np.ones(len(who), dtype=bool)))
                    at, cell, share, part, visits = (np.concatenate(c) for c in zip(*out))
                    take = pa.array(some[at])
                    bytes_ = np.asarray(raw.take(pa.array(some)).flatten().cast(pa.float32())).reshape(-1, d)
                    blobs = pa.array([r.tobytes() for r in bytes_], pa.binary()).take(pa.array(at))
                    yield pa.RecordBatch.from_arrays([pa.array((d << 44) + (cell << 20) + share), pa.array(part), pa.array(visits), b.column(0).take(take), blobs], ["bucket", "part", "visits", "k", "v"])

    return one.select("k", "v1", "v").mapInArrow(place, f"bucket bigint, part bigint, visits boolean, k {kind}, v binary")


def near(x: np.ndarray, y: np.ndarray, raw_x: np.ndarray, raw_y: np.ndarray, threshold: float) -> np.ndarray:
    """Which rows have at least this cosine: short floats where they decide, and exact ones of the raw vectors close to the threshold."""
    c = x @ y.T
    unsure = 2e-7 * (x.shape[1] + 8)
    ok = c >= threshold + unsure
    i, j = np.nonzero((c >= threshold - unsure) & ~ok)
    for a in range(0, len(i), 1 << 14):
        p, q = raw_x[i[a : a + (1 << 14)]].astype(np.float64), raw_y[j[a : a + (1 << 14)]].astype(np.float64)
        ok[i[a : a + (1 << 14)], j[a : a + (1 << 14)]] = (p * q).sum(axis=1) / np.sqrt((p * p).sum(axis=1) * (q * q).sum(axis=1)) >= threshold
    return ok


def close_pairs(members: DataFrame, threshold: float) -> DataFrame:
    """members (bucket, part, visits, k, v), sorted by the first three -> (a, b): links that connect what all near pairs of members, and of members and visitors, connect.

    Every such pair has its cosine compared. What the pairs join is given as links to the first member of a group, so a
    bucket of n near copies gives n links and not all its pairs.
    """
    kind = dict(members.dtypes)["k"]

    def linked(batches):
        for table, lo, hi in buckets(batches, 2):
            names, home = table.column(3).slice(lo, hi - lo), int(hi - lo - pc.sum(table.column(2).slice(lo, hi - lo)).as_py())
            if not home:
                continue
            raw = np.frombuffer(b"".join(table.column(4).slice(lo, hi - lo).to_pylist()), dtype=np.float32).reshape(hi - lo, -1)
            long = raw.astype(np.float64)
            x = (long / np.sqrt((long * long).sum(axis=1))[:, None]).astype(np.float32)
            del long
            group = np.arange(home)
            for a in range(0, home, BLOCK):
                z = min(home, a + BLOCK)
                ok = near(x[a:z], x[a:home], raw[a:z], raw[a:home], threshold)
                for r in np.flatnonzero(ok.sum(axis=1) > 1).tolist():
                    joined = np.unique(group[a:][ok[r]])
                    if len(joined) > 1:
                        first = np.arange(home)
                        first[joined] = joined[0]
                        group = first[group]
            one, other = [np.flatnonzero(group != np.arange(home))], [group[group != np.arange(home)]]
            for a in range(home, hi - lo, BLOCK):
                z = min(hi - lo, a + BLOCK)
                i, j = np.nonzero(near(x[a:z], x[:home], raw[a:z], raw[:home], threshold))
                pair = np.unique((i + a) * home + group[j])
                one.append(pair // home), other.append(pair % home)
            a, b = (names.take(pa.array(np.concatenate(c))) for c in (one, other))
            yield from pa.Table.from_arrays([a, b], ["a", "b"]).to_batches()

    return members.mapInArrow(linked, f"a {kind}, b {kind}")


def cosines(pairs: DataFrame, vectors: DataFrame) -> DataFrame:
    """pairs (a, b) -> (a, b, similarity): the largest cosine of any vectors of the two keys. Vectors of other lengths are not compared."""
    kind = dict(vectors.dtypes)["k"]
    named = pairs.select(F.col("a").alias("k")).union(pairs.select(F.col("b").alias("k"))).distinct()
    some = vectors.join(named, "k", "left_semi")
    both = pairs.join(some.select(F.col("k").alias("a"), F.col("v").alias("x")), "a").join(some.select(F.col("k").alias("b"), F.col("v").alias("y")), "b").where("size(x) = size(y)")

    def cosine(batches):
        for b in batches:
            x, y = (np.asarray(c.flatten().cast(pa.float64())) for c in (b.column(2), b.column(3)))
            lens = np.asarray(pc.list_value_length(b.column(2)), dtype=np.int64)
            doc = np.repeat(np.arange(len(lens)), lens)
            xy, xx, yy = (np.bincount(doc, weights=w, minlength=len(lens)) for w in (x * y, x * x, y * y))
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(xy / np.sqrt(xx * yy))], ["a", "b", "c"])

    found = both.select("a", "b", "x", "y").mapInArrow(cosine, f"a {kind}, b {kind}, c double")
    return found.groupBy("a", "b").agg(F.max("c").alias("similarity"))


def duplicates(vectors: DataFrame, key: str = "vec_id", vector: str = "embedding", threshold: float = THRESHOLD, recall: float = 1.0, hot: int = HOT) -> DataFrame:
    """Result: key, duplicate_of, similarity (their cosine); one row for each vector that is to go, with the one of its group that stays.

    The smallest key of a group stays; a group is a connected component of all pairs whose cosine is at least the threshold.
    All of them are found, whatever `recall` asks for. `hot`: members that a cell has before there are more than CELLS of
    them. Equal vectors are one in the cells. Only vectors of one length are compared.
    Null, empty and zero vectors, those with NaN or infinity, and null keys are in no group. A key that repeats with several
    vectors is near whatever any of them is near; its similarity is the largest one. Other columns are ignored. An empty table gives no rows.
    """
    rows = vectors.select(F.col(key).alias("k"), F.col(vector).cast("array<float>").alias("v")).where("k is not null and v is not null")
    usable = rows.where(F.exists("v", lambda e: e != 0) & ~F.exists("v", lambda e: e.isNull() | F.isnan(e) | (F.abs(e) == float("inf"))))
    named = usable.select("k", "v", F.xxhash64("v").alias("v1"), F.xxhash64(F.lit(1), "v").alias("v2"))
    one = written(named.groupBy("v1", "v2").agg(F.min("k").alias("k"), F.first("v").alias("v")), "distinct-vectors")
    copies = named.select("v1", "v2", F.col("k").alias("b")).join(one.select("v1", "v2", F.col("k").alias("a")), ["v1", "v2"]).where("a != b").select("a", "b")
    n = one.count()
    most = max(hot, min(MOST, -(-n // CELLS)))
    pivots: dict[int, list] = {}
    for (v,) in one.orderBy("v1", "v2").select("v").limit(-(-n // most)).collect():
        pivots.setdefault(len(v), []).append(v)
    cells = Cells({d: next(unit(pa.array(p, pa.list_(pa.float32()))))[1] for d, p in pivots.items()}, threshold, most)
    counted(one, cells)
    members = placed(one, cells).repartition("bucket", "part").sortWithinPartitions("bucket", "part", "visits")
    close = written(close_pairs(members, threshold).unionByName(copies), "near")
    found = written(components(close).where("node != root"), "members")
    for t in (one, close):
        drop_written(t)
    return cosines(found.select(F.col("node").alias("a"), F.col("root").alias("b")), usable).select(F.col("a").alias(key), F.col("b").alias("duplicate_of"), "similarity")
