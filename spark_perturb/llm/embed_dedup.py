"""Near-duplicates among vectors: an exact metric range join over pivots."""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from spark_perturb.llm.common import col, fresh, written
from spark_perturb.llm.graph import connected_components

MIN_COSINE = 0.95
#: Cells: at least so many, one for each so many distinct vectors, at most so many (pivots are sent to all tasks).
MIN_CELLS, CELL_VECTORS, MAX_CELLS = 32, 4000, 4096
#: Home vectors that one task compares with a cell's visitors at a time, and visitors in a block.
HOME_CHUNK, BLOCK = 4096, 2048
_SLACK = 1e-4


def _clean(vectors: pa.Array) -> list[tuple[np.ndarray, np.ndarray]]:
    """(rows that can link, their unit vectors in double precision), for each length of list in a batch."""
    lists = vectors.to_pylist()
    good = [i for i, v in enumerate(lists) if v and None not in v]
    sizes = {len(lists[i]) for i in good}
    out = []
    for n in sorted(sizes):
        at = np.array([i for i in good if len(lists[i]) == n], np.int64)
        x = np.array([lists[i] for i in at], np.float64).reshape(len(at), n)
        norms = np.sqrt((x * x).sum(axis=1))
        ok = np.isfinite(x).all(axis=1) & (norms > 0) & np.isfinite(norms)
        out.append((at[ok], x[ok] / norms[ok, None]))
    return out


def unit_vectors(df: DataFrame, id_col: str, vector_col: str) -> DataFrame:
    """(vec_id, unit): unit is the normalised vector as little-endian doubles, null where a vector links with nothing."""

    def batches(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in it:
            units: list[bytes | None] = [None] * b.num_rows
            for at, x in _clean(b.column(1)):
                for i, row in zip(at.tolist(), x.astype("<f8"), strict=True):
                    units[i] = row.tobytes()
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(units, pa.binary())], ["vec_id", "unit"])

    rows = df.select(col(id_col).cast("long").alias("vec_id"), col(vector_col).alias("v"))
    return rows.mapInArrow(batches, "vec_id long, unit binary")


def _pivots(distinct: DataFrame, n: int) -> dict[int, np.ndarray]:
    """Pivots: the distinct vectors with the least hash; ``MAX_CELLS`` at most."""
    rows = distinct.orderBy(F.xxhash64("unit"), "unit").limit(n).select("unit").collect()
    by_size: dict[int, list[np.ndarray]] = {}
    for r in rows:
        by_size.setdefault(len(r["unit"]), []).append(np.frombuffer(r["unit"], "<f8"))
    return {k: np.stack(v) for k, v in by_size.items()}


def cells(distinct: DataFrame, pivots: dict[int, np.ndarray], min_cosine: float) -> DataFrame:
    """(dims, cell, home, part, node, copies, unit): each vector in the cell of its nearest pivot, and as a visitor in
    every cell where a vector within the radius can be at home.

    With p the nearest pivot of x and q the cell's, a vector y nearer to q than to p lies beyond the plane halfway
    between them, and x's distance from that plane is (|x-q|^2 - |x-p|^2) / (2|p-q|). If that is over the radius, the
    triangle inequality keeps x out of the cell. Lists of another length than any pivot's make one cell of their own.
    """
    radius = math.sqrt(2 - 2 * min_cosine) + 1e-9

    def batches(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        apart = {}
        for k, p in pivots.items():
            d = np.sqrt(np.maximum((p * p).sum(1)[:, None] + (p * p).sum(1) - 2 * p @ p.T, 0))
            np.fill_diagonal(d, np.inf)
            apart[k] = d
        for b in it:
            units = b.column(1).to_pylist()
            for size in sorted(set(map(len, units))):
                at = np.array([i for i, u in enumerate(units) if len(u) == size], np.int64)
                if size in pivots:
                    x = np.stack([np.frombuffer(units[i], "<f8") for i in at])
                    sims = x @ pivots[size].T
                    home = sims.argmax(axis=1)
                    best = sims[np.arange(len(at)), home]
                    plane = (best[:, None] - sims) / np.maximum(apart[size][home], 1e-12)
                    row, cell = np.nonzero(plane <= radius)
                    own = cell == home[row]
                else:
                    row, cell, own = np.arange(len(at)), np.zeros(len(at), np.int64), np.ones(len(at), bool)
                for s in range(0, len(row), 8192):
                    pick = at[row[s : s + 8192]]
                    yield pa.RecordBatch.from_arrays(
                        [
                            pa.array(np.full(len(pick), size, np.int32)),
                            pa.array(cell[s : s + 8192].astype(np.int32)),
                            pa.array(own[s : s + 8192]),
                            b.column(0).take(pa.array(pick)),
                            b.column(2).take(pa.array(pick)),
                            b.column(1).take(pa.array(pick)),
                        ],
                        ["dims", "cell", "home", "node", "copies", "unit"],
                    )

    return distinct.select("node", "unit", "copies").mapInArrow(batches, "dims int, cell int, home boolean, node long, copies long, unit binary")


def _join_cell(min_cosine: float):
    """Rows sorted by (cell, part), homes first: holds a part's home vectors and lets the visitors pass in blocks."""

    def compare(home, x, node, copies, links, least):
        """Counts links of the home vectors with a block and merges component labels of both."""
        y = np.stack(x)
        ids, many = np.array(node), np.array(copies)
        label = ids.copy()
        s = home["f32"] @ y.astype(np.float32).T
        i, j = np.nonzero(s >= min_cosine - _SLACK)
        keep = home["node"][i] != ids[j]
        i, j = i[keep], j[keep]
        if len(i):
            exact = np.concatenate([np.einsum("ij,ij->i", home["f64"][i[k : k + 65536]], y[j[k : k + 65536]]) for k in range(0, len(i), 65536)])
            i, j = i[exact >= min_cosine], j[exact >= min_cosine]
        if not len(i):
            return None
        np.add.at(links, i, many[j])
        start = least.copy()
        while True:  # labels sink to the least of the block's component
            before = (least.copy(), label.copy())
            np.minimum.at(least, i, label[j])
            np.minimum.at(label, j, least[i])
            if (least == before[0]).all() and (label == before[1]).all():
                break
        touched, sunk = np.unique(j), least != start  # a home vector hangs on each label that it has had
        return np.concatenate([ids[touched], home["node"][sunk]]), np.concatenate([label[touched], least[sunk]])

    def run(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key, home, buffer = None, None, []
        homes: list[tuple] = []
        links = least = None

        def flush():
            nonlocal buffer, home, links, least
            if home is None and homes:
                nodes = np.array([h[0] for h in homes])
                f64 = np.stack([np.frombuffer(h[2], "<f8") for h in homes])
                home = {"node": nodes, "f64": f64, "f32": f64.astype(np.float32)}
                links, least = np.zeros(len(nodes), np.int64), nodes.copy()
            got = None
            if home is not None and buffer:
                got = compare(home, [np.frombuffer(r[2], "<f8") for r in buffer], [r[0] for r in buffer], [r[1] for r in buffer], links, least)
            buffer = []
            return got

        def edges(a, b, n):
            return pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64()), pa.array(n, pa.int64())], ["a", "b", "n"])

        for b in it:
            cols = [b.column(k).to_pylist() for k in range(7)]
            for dims, cell, part, visit, node, copies, unit in zip(*cols, strict=True):
                if (dims, cell, part) != key:
                    if (got := flush()) is not None:
                        yield edges(got[0], got[1], np.zeros(len(got[0]), np.int64))
                    if home is not None:
                        yield edges(home["node"], least, links)
                    key, home, homes, links, least = (dims, cell, part), None, [], None, None
                if not visit:
                    homes.append((node, copies, unit))
                buffer.append((node, copies, unit))
                if visit and len(buffer) >= BLOCK and (got := flush()) is not None:
                    yield edges(got[0], got[1], np.zeros(len(got[0]), np.int64))
        if (got := flush()) is not None:
            yield edges(got[0], got[1], np.zeros(len(got[0]), np.int64))
        if home is not None:
            yield edges(home["node"], least, links)

    return run


def range_join(distinct: DataFrame, n_distinct: int, min_cosine: float) -> DataFrame:
    """(a, b, n): edges of star forests that join what links, and with each vector's own row the number n of vectors,
    copies counted, that it links with. A cell with many home vectors is split into parts, each of which sees all of
    the cell, so a task holds at most about ``HOME_CHUNK`` vectors and a block."""
    pivots = _pivots(distinct, min(MAX_CELLS, max(MIN_CELLS, n_distinct // CELL_VECTORS)))
    spread = written(cells(distinct, pivots, min_cosine), "embed-cells")
    parts = spread.filter("home").groupBy("dims", "cell").agg(F.ceil(F.count("*") / HOME_CHUNK).cast("int").alias("parts"))
    rows = spread.join(F.broadcast(parts), ["dims", "cell"])  # one row for each pivot: the pivots are broadcast as well
    mine = F.pmod(F.xxhash64("node"), F.col("parts")).cast("int")
    rows = rows.withColumn("part", F.explode(F.sequence(F.lit(0), F.col("parts") - 1))).withColumn("visit", ~(F.col("home") & (F.col("part") == mine)))
    rows = rows.select("dims", "cell", "part", "visit", "node", "copies", "unit").repartition("dims", "cell", "part").sortWithinPartitions("dims", "cell", "part", "visit")
    return rows.mapInArrow(_join_cell(min_cosine), "a long, b long, n long")


def embedding_report(df: DataFrame, id_col: str = "vec_id", vector_col: str = "embedding", min_cosine: float = MIN_COSINE) -> DataFrame:
    """One row per row of ``df``: vec_id, n_links, component_id, kept.

    Pairs link when their cosine in double precision is at least ``min_cosine``; vectors that are null, empty, zero or
    hold null or non-finite components link with nothing, nor do vectors of different lengths. Vectors of equal
    direction are one node with a number of copies, so copies are never paired. component_id is the least vec_id
    reachable, itself included; kept says that it is the row's own (of rows that repeat an id, each that has it).
    Extra columns are not read; an empty table gives an empty result.
    """
    units = written(unit_vectors(df, id_col, vector_col).withColumn("row_no", F.monotonically_increasing_id()), "embed-units")
    nodes = units.filter("unit is not null and vec_id is not null").groupBy("unit").agg(F.min("vec_id").alias("node"), F.count("*").alias("copies"))
    nodes = written(nodes, "embed-nodes")
    joined = written(range_join(nodes, nodes.count(), min_cosine), "embed-links")
    roots = connected_components(joined.select("a", "b"))
    links = joined.groupBy("a").agg(F.sum("n").alias("n")).withColumnRenamed("a", "node")
    facts = nodes.join(links, "node", "left").join(roots, "node", "left")
    facts = written(
        facts.select("unit", (F.coalesce("n", F.lit(0)) + F.col("copies") - 1).alias("n_links"), F.coalesce("root", "node").alias("component_id")), "embed-facts"
    )
    joins = units.join(facts, "unit", "left")
    linked = F.col("vec_id").isNotNull()
    comp = F.when(linked, F.coalesce("component_id", "vec_id"))
    return joins.select(
        "vec_id", F.when(linked, F.coalesce("n_links", F.lit(0))).otherwise(0).cast("long").alias("n_links"), comp.alias("component_id"), F.coalesce(F.col("vec_id") == comp, F.lit(True)).alias("kept")
    )


def drop_near_vectors(df: DataFrame, id_col: str = "vec_id", vector_col: str = "embedding", min_cosine: float = MIN_COSINE) -> DataFrame:
    """The rows of ``df`` whose vector is kept, with all columns; rows with a null id stay."""
    (gone_id,) = fresh(df, "gone")
    gone = embedding_report(df, id_col, vector_col, min_cosine).filter("not kept").select(F.col("vec_id").alias(gone_id)).distinct()
    return df.join(gone, col(id_col) == F.col(gone_id), "left_anti")
