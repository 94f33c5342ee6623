"""Packing of documents into fixed-length sequences by best-two-fit."""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from spark_perturb.llm import tokens
from spark_perturb.llm.common import col, written

SEQUENCE = 2048
END_ID = 0
#: Sequences that one task packs: the loss is less than one sequence for each such group.
GROUP_SEQUENCES = 1024

PIECES = "doc_id long, piece int, start long, length long, ids_crc32 long, ids binary"


def cut(ids: bytes, size: int = SEQUENCE) -> list[tuple[int, bytes]]:
    """(start, ids) of each piece. Longer documents are cut into whole pieces; the first takes what is left over."""
    n = len(ids) // 4
    if n <= size:
        return [(0, ids)]
    edges = [0, *range(n % size or size, n + 1, size)]
    return [(s, ids[4 * s : 4 * e]) for s, e in zip(edges, edges[1:], strict=False)]


def pieces(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", keep_ids: bool = True, vocabulary: str = tokens.VOCABULARY, size: int = SEQUENCE) -> DataFrame:
    """The documents' pieces with their ids as little-endian uint32 (null unless ``keep_ids``). Null texts are empty:
    their one piece is the end id alone."""

    def batches(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        end = END_ID.to_bytes(4, "little")
        for b in it:
            for at in range(0, b.num_rows, 512):
                part = b.slice(at, 512)
                out = [
                    (doc, k, s, len(x) // 4, zlib.crc32(x), x if keep_ids else None)
                    for doc, text in zip(part.column(0).to_pylist(), part.column(1).to_pylist(), strict=True)
                    for k, (s, x) in enumerate(cut(tokens.encode(text or "", vocabulary) + end, size))
                ]
                types = (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.binary())
                yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in out], t) for i, t in enumerate(types)], ["doc_id", "piece", "start", "length", "ids_crc32", "ids"])

    return df.select(col(id_col).cast("long").alias("doc_id"), col(text_col).alias("text")).mapInArrow(batches, PIECES)


class _Lengths:
    """Unpacked documents by length; a bit set finds the largest length at or below a bound."""

    def __init__(self, lengths: np.ndarray, size: int) -> None:
        self.size = size
        order = np.argsort(lengths, kind="stable")
        self.rows: list[list[int]] = [[] for _ in range(size + 1)]
        for i in order[::-1].tolist():
            self.rows[lengths[i]].append(i)
        self.mask = sum(1 << n for n in range(1, size + 1) if self.rows[n])

    def largest(self, bound: int) -> int:
        return (self.mask & ((2 << bound) - 1)).bit_length() - 1 if bound > 0 else -1

    def take(self, length: int) -> int:
        row = self.rows[length].pop()
        if not self.rows[length]:
            self.mask ^= 1 << length
        return row

    def put(self, length: int, row: int) -> None:
        self.rows[length].append(row)
        self.mask |= 1 << length

    def best_two(self, room: int, above: int) -> tuple[int, int] | None:
        """Two lengths whose sum is at most ``room`` and the largest above ``above``; the first such from below half."""
        best = None
        big = self.largest(room - 1)
        while big > 0:
            small = self.largest(min(big, room - big))
            if small == big and len(self.rows[big]) < 2:
                small = self.largest(big - 1)
            if small > 0 and big + small > above:
                above, best = big + small, (big, small)
                if above == room:
                    break
            if 2 * big <= above:
                break
            big = self.largest(big - 1)
        return best


def best_two_fit(lengths: np.ndarray, size: int = SEQUENCE) -> tuple[np.ndarray, np.ndarray]:
    """(bin, offset) of each document. A bin opens with the largest unpacked document and takes the largest that fits
    until none does; then its smallest document gives way to two unpacked ones that fill the wider gap further, as
    long as that helps. Zero lengths are not allowed; equal lengths are taken in the given order."""
    left = _Lengths(lengths, size)
    bins, offsets = np.full(len(lengths), -1, np.int64), np.zeros(len(lengths), np.int64)
    number = 0
    while (longest := left.largest(size)) > 0:
        held: list[tuple[int, int]] = [(longest, left.take(longest))]
        gap = size - longest
        while gap:
            while (n := left.largest(gap)) > 0:
                held.append((n, left.take(n)))
                gap -= n
            if not gap or len(held) < 2:
                break
            small, row = held[-1]  # taken in falling order
            two = left.best_two(gap + small, small)
            if two is None:
                break
            held.pop()
            left_rows = [(n, left.take(n)) for n in two]
            left.put(small, row)
            held.extend(left_rows)
            held.sort(key=lambda x: -x[0])
            gap += small - sum(two)
        at = 0
        for n, row in held:
            bins[row], offsets[row] = number, at
            at += n
        number += 1
    return bins, offsets


def _pack_group(group: tuple, table: pa.Table) -> pa.Table:
    table = table.sort_by("row_no")
    bins, offsets = best_two_fit(table.column("length").to_numpy())
    ids = (int(group[0].as_py()) << 32) + bins
    return table.select(["row_no"]).append_column("sequence_id", pa.array(ids)).append_column("offset", pa.array(offsets))


def assign(pieces_table: DataFrame) -> DataFrame:
    """(row_no, sequence_id, offset) for a table of (row_no, length). Rows are dealt to groups by a hash of their
    number, so no document, source or group of copies is a hot one; a group is packed in one task of bounded size."""
    total = pieces_table.agg(F.coalesce(F.sum("length"), F.lit(0))).first()[0]
    groups = max(1, -(-total // (SEQUENCE * GROUP_SEQUENCES)))
    dealt = pieces_table.select("row_no", "length", F.pmod(F.xxhash64("row_no"), F.lit(groups)).alias("pack"))
    return dealt.groupBy("pack").applyInArrow(_pack_group, "row_no long, sequence_id long, offset long")


def pack(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", keep_ids: bool = False, vocabulary: str = tokens.VOCABULARY) -> DataFrame:
    """One row per piece: doc_id, piece, start, length, ids_crc32, sequence_id, offset (and ids with ``keep_ids``).

    A document is its ids and the end id; documents of more than 2048 ids are cut into pieces of 2048, the first
    shorter. Null and empty texts are the end id alone. Repeated rows are separate documents; extra columns are not
    read; an empty table gives no sequences.
    """
    cut_up = pieces(df, id_col, text_col, keep_ids, vocabulary).withColumn("row_no", F.monotonically_increasing_id())
    table = written(cut_up if keep_ids else cut_up.drop("ids"), "pack-pieces")
    placed = assign(table.select("row_no", "length"))
    out = table.join(placed, "row_no")
    return out.select("doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset", *(["ids"] if keep_ids else []))


def sequences(packed: DataFrame) -> DataFrame:
    """(sequence_id, ids): the sequences themselves, from :func:`pack` with ``keep_ids``; at most 2048 ids a row."""
    parts = packed.groupBy("sequence_id").agg(F.sort_array(F.collect_list(F.struct("offset", "ids"))).alias("parts"))
    return parts.select("sequence_id", F.aggregate("parts", F.lit(b"").cast("binary"), lambda a, x: F.concat(a, x["ids"])).alias("ids"))
