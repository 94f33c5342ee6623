"""SimHash near-duplicates: fingerprints, sharded BK-trees, components."""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from spark_perturb.llm.common import col, without, written
from spark_perturb.llm.graph import connected_components

RADIUS = 3
#: Random fingerprints of a shard, at most, on average: more of them in all take longer shard keys.
SHARD_PRINTS = 64
_LOWER = bytes(range(65)) + bytes(range(97, 123)) + bytes(range(91, 256))
_CHUNK = 1 << 16


def split_words(text: bytes | None) -> list[bytes]:
    """The words of a UTF-8 text, A-Z in lower case: runs of bytes other than ASCII white space."""
    return text.translate(_LOWER).split() if text else []


def shingle_hashes(words: list[bytes], width: int, seed: int = 42) -> list[int]:
    """The XXH64 of each run of ``width`` words; ``width`` words or fewer make one shingle."""
    joined = b" ".join(words)
    digest = xxhash.xxh64_intdigest
    if len(words) <= width:
        return [digest(joined, seed)]
    sizes = np.fromiter(map(len, words), np.int64, len(words))
    stop = np.cumsum(sizes + 1) - 1
    start = stop - sizes
    return [digest(joined[s:e], seed) for s, e in zip(start[: len(words) - width + 1].tolist(), stop[width - 1 :].tolist(), strict=True)]


def fingerprint(text: bytes | None, width: int = 3, seed: int = 42) -> int:
    """The 64-bit SimHash of a UTF-8 text: a bit is 1 if over half of the shingles' XXH64 have it set.

    Lower-cases A-Z only; words are runs of bytes other than ASCII white space; fewer than ``width`` words make one
    shingle; no words (null, empty, blank) give 0.
    """
    words = split_words(text)
    return majority_bits(shingle_hashes(words, width, seed)) if words else 0


def majority_bits(hashes: list[int]) -> int:
    """The fingerprint of a text's shingle hashes, repeats included."""
    set_in = np.zeros(64, np.int64)
    for at in range(0, len(hashes), _CHUNK):
        part = np.array(hashes[at : at + _CHUNK], dtype="<u8")
        set_in += np.unpackbits(part.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    bits = np.packbits(2 * set_in > len(hashes), bitorder="little")
    return int.from_bytes(bits.tobytes(), "little")


def fingerprints(df: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, fp): fp is the fingerprint as a signed 64-bit integer; one row per row, whole texts."""

    def batches(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in it:
            fps = np.fromiter((fingerprint(t) for t in b.column(1).cast(pa.binary()).to_pylist()), np.uint64, b.num_rows)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(fps.view(np.int64))], ["doc_id", "fp"])

    rows = df.select(col(id_col).cast("long").alias("doc_id"), col(text_col).alias("text"))
    return rows.mapInArrow(batches, "doc_id long, fp long")


class LinkTree:
    """A BK-tree of distinct fingerprints that reports components instead of pairs.

    Children are keyed by their integer Hamming distance to the parent; a search follows only edges within the radius
    of its own distance. A subtree that is wholly in the component the search has already joined is skipped: it can
    add no component. So a dense ball costs about one path for each of its members, not a pair for each two.
    """

    def __init__(self, radius: int = RADIUS) -> None:
        self.radius, self.values, self.children, self.parent, self.only = radius, [], [], [], []

    def find(self, i: int) -> int:
        p = self.parent
        while p[i] != i:
            p[i] = p[p[i]]
            i = p[i]
        return i

    def add(self, value: int) -> None:
        values, children, parent, only, find, r = self.values, self.children, self.parent, self.only, self.find, self.radius
        new = len(values)
        parent.append(new)
        stack = [0] if values else []
        while stack:
            i = stack.pop()
            d = (value ^ values[i]).bit_count()
            if d <= r:
                x, y = find(i), find(new)
                if x != y:
                    parent[max(x, y)] = min(x, y)
            own = find(new)
            for edge, child in children[i].items():
                if d - r <= edge <= d + r and (only[child] < 0 or find(only[child]) != own):
                    stack.append(child)
        values.append(value)
        children.append({})
        only.append(new)
        if new:
            i, own = 0, find(new)
            while True:
                if only[i] >= 0 and find(only[i]) != own:
                    only[i] = -1  # from now on the subtree holds more than one component, as far as is known
                d = (value ^ values[i]).bit_count()
                if (nxt := children[i].get(d)) is None:
                    children[i][d] = new
                    return
                i = nxt


def shard_links(values: list[int], nodes: list[int], radius: int = RADIUS) -> list[tuple[int, int]]:
    """Edges (node, least node of its component) for distinct fingerprints of one shard; linear in their number."""
    if len(values) == 2:
        return [(max(nodes), min(nodes))] if (values[0] ^ values[1]).bit_count() <= radius else []
    tree = LinkTree(radius)
    for v in values:
        tree.add(v)
    least: dict[int, int] = {}
    roots = [tree.find(i) for i in range(len(values))]
    for root, node in zip(roots, nodes, strict=True):
        least[root] = min(node, least.get(root, node))
    return [(node, least[root]) for root, node in zip(roots, nodes, strict=True) if node != least[root]]


def _links(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Sorted rows (band, key, fp, node): builds a shard's tree when its rows have passed."""
    mask, held, out = (1 << 64) - 1, None, []
    values: list[int] = []
    nodes: list[int] = []

    def close() -> None:
        if len(values) > 1:
            out.extend(shard_links(values, nodes))

    for b in it:
        band, key, fp, node = (b.column(i).to_pylist() for i in range(4))
        for k, f, n in zip(zip(band, key, strict=True), fp, node, strict=True):
            if k != held:
                close()
                held, values, nodes = k, [], []
            values.append(f & mask)
            nodes.append(n)
        if out:
            yield pa.RecordBatch.from_arrays([pa.array([x[i] for x in out], pa.int64()) for i in (0, 1)], ["a", "b"])
            out.clear()
    close()
    if out:
        yield pa.RecordBatch.from_arrays([pa.array([x[i] for x in out], pa.int64()) for i in (0, 1)], ["a", "b"])


def shard_keys(n: int, radius: int = RADIUS) -> list[list[tuple[int, int]]]:
    """The bits that make up each shard key, as lists of (lowest bit, bits), for ``n`` distinct fingerprints.

    Of b blocks of bits, two fingerprints within the radius agree on b - radius at least: a key for each choice of so
    many blocks. More blocks make more and longer keys; the fewest whose shards stay small are taken: 4 keys of 16 bits
    up to 4 million fingerprints, 10 of 25 up to 2 thousand million, 20 of 31 up to 10**11."""
    for blocks in range(radius + 1, 2 * radius + 3):
        edges = [64 * k // blocks for k in range(blocks + 1)]
        parts = [(a, b - a) for a, b in zip(edges, edges[1:], strict=False)]
        keys = [list(c) for c in combinations(parts, blocks - radius)]
        if n >> min(sum(w for _, w in k) for k in keys) < SHARD_PRINTS:
            break
    return keys


def _key(blocks: list[tuple[int, int]]) -> Column:
    out, at = F.lit(0).cast("long"), 0
    for low, bits in blocks:
        out = out.bitwiseOR(F.shiftleft(F.shiftrightunsigned("fp", low).bitwiseAND(F.lit((1 << bits) - 1)), at))
        at += bits
    return out


def link_edges(distinct: DataFrame, n: int | None = None) -> DataFrame:
    """Edges between the nodes of distinct fingerprints (fp, node) that differ in at most ``RADIUS`` bits, as stars.

    Each value of a shard key is a shard, and every pair to be linked meets in one; see :func:`shard_keys`. A tree goes
    to its shard's queries by the exchange: all trees together grow with the data and are not broadcast.
    """
    keys = shard_keys(distinct.count() if n is None else n)
    shards = F.array(*(F.struct(F.lit(b).alias("band"), _key(k).alias("key")) for b, k in enumerate(keys)))
    rows = distinct.select(F.explode(shards).alias("s"), "fp", "node").select("s.band", "s.key", "fp", "node")
    return rows.repartition("band", "key").sortWithinPartitions("band", "key", "node").mapInArrow(_links, "a long, b long")


def simhash_report(df: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per row of ``df``: doc_id, fingerprint (16 lower-case hex digits), component_id.

    Fingerprints link at ``RADIUS`` or fewer differing bits; component_id is the least doc_id reachable by links.
    Texts without words have fingerprint zero and link like any other; equal fingerprints are one node, so copies are
    never paired. A null id gets the component of the rows it links with, or null. Repeated rows and extra columns
    change nothing; an empty table gives an empty result.
    """
    fps = written(fingerprints(df, id_col, text_col), "simhash-fps")
    distinct = written(fps.groupBy("fp").agg(F.min("doc_id").alias("node")).filter("node is not null"), "simhash-nodes")
    roots = connected_components(link_edges(distinct))
    comp = written(
        distinct.join(roots, distinct["node"] == roots["node"], "left").select("fp", F.coalesce("root", distinct["node"]).alias("component_id")), "simhash-components"
    )
    return fps.join(comp, "fp", "left").select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def drop_near_duplicates(df: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows of ``df`` whose id is their component's, with all columns; rows with a null id stay."""
    return without(df, id_col, simhash_report(df, id_col, text_col).filter("doc_id <> component_id").select("doc_id").distinct())
