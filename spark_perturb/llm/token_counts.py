"""Edit-aware token counts: a segment tree over a document's pre-token runs."""

from __future__ import annotations

import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from spark_perturb.llm import tokens
from spark_perturb.llm.common import col

#: Characters of a leaf, about: a leaf is a run of pre-tokens, and the unit that is encoded anew.
LEAF_CHARS = 512
_BREAK = re.compile(r" (?=\S)")


class CountTree:
    """Token counts of a text under edits.

    The pre-tokenizer breaks before every space that a non-space follows, whatever stands before it, so a text cut at
    such places has the sum of its parts' counts. Leaves are parts of about ``LEAF_CHARS`` characters; inner nodes of
    the segment tree hold the characters and the tokens below. An edit encodes the leaves that it touches, and as
    boundary context the leaf before them where the first no longer begins with such a place; then the sums on the
    paths above change. The tree is rebuilt over the leaves only when they outgrow it."""

    def __init__(self, text: str, vocabulary: str = tokens.VOCABULARY, leaf_chars: int = LEAF_CHARS) -> None:
        self.vocabulary, self.leaf_chars, self.encoded_chars = vocabulary, leaf_chars, 0
        self.leaves: list[tuple[str, int]] = self._encode(text)
        self._build()

    def _encode(self, text: str) -> list[tuple[str, int]]:
        self.encoded_chars += len(text)
        out, start = [], 0
        while len(text) - start > self.leaf_chars and (m := _BREAK.search(text, start + self.leaf_chars)):
            out.append(text[start : m.start()])
            start = m.start()
        out.append(text[start:])
        return [(t, tokens.count(t, self.vocabulary)) for t in out]

    def _build(self) -> None:
        self.width = 1
        while self.width < max(1, len(self.leaves)):
            self.width *= 2
        self.chars = [0] * (2 * self.width)
        self.tokens = [0] * (2 * self.width)
        for k, (t, n) in enumerate(self.leaves):
            self.chars[self.width + k], self.tokens[self.width + k] = len(t), n
        for i in range(self.width - 1, 0, -1):
            self._sum(i)

    def _sum(self, i: int) -> None:
        self.chars[i] = self.chars[2 * i] + self.chars[2 * i + 1]
        self.tokens[i] = self.tokens[2 * i] + self.tokens[2 * i + 1]

    @property
    def total(self) -> int:
        return self.tokens[1]

    @property
    def length(self) -> int:
        return self.chars[1]

    def text(self) -> str:
        return "".join(t for t, _ in self.leaves)

    def _leaf_at(self, offset: int) -> tuple[int, int]:
        """(leaf, its first character) that holds a character, or ends the text."""
        i, start = 1, 0
        while i < self.width:
            i *= 2
            if offset - start >= self.chars[i] and start + self.chars[i] < self.length:
                start += self.chars[i]
                i += 1
        return i - self.width, start

    def prefix(self, leaf: int) -> int:
        """Tokens of the leaves before ``leaf``."""
        i, out = leaf + self.width, 0
        while i > 1:
            if i & 1:
                out += self.tokens[i - 1]
            i //= 2
        return out

    def edit(self, start: int, end: int, new: str) -> int:
        """Replaces characters [start, end) and returns the tokens of the whole text."""
        start, end = max(0, min(start, self.length)), max(0, min(end, self.length))
        end = max(start, end)
        a, at = self._leaf_at(start)
        b, b_at = self._leaf_at(max(start, end - 1))
        body = self.leaves[a][0][: start - at] + new + self.leaves[b][0][end - b_at :]
        # the part must begin at a place of breaking and so must what follows it
        while a > 0 and not _BREAK.match(body):
            a -= 1
            body = self.leaves[a][0] + body
        while b + 1 < len(self.leaves) and not self.leaves[b + 1][0]:
            b += 1
        fresh = self._encode(body)
        old = b - a + 1
        self.leaves[a : b + 1] = fresh
        if len(fresh) == old:
            touched = {(self.width + a + k) for k in range(old)}
            for i in touched:
                t, n = self.leaves[i - self.width]
                self.chars[i], self.tokens[i] = len(t), n
            while touched := {i // 2 for i in touched if i > 1}:
                for i in touched:
                    self._sum(i)
        else:
            self._build()  # numbers only; nothing is encoded
        return self.total


#: The edits that the query makes in each document: (where, of what share, characters taken, text put).
SCRIPT = ((0.0, 16, ""), (0.5, 0, " [reviewed] "), (0.75, 24, "an edit"), (1.0, 0, "\nEnd."))


def edited(text: str, script=SCRIPT) -> str:
    """What the script makes of a text, by plain string work."""
    for share, taken, new in script:
        at = int(len(text) * share)
        text = text[:at] + new + text[at + taken :]
    return text


def counts(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", script=SCRIPT, vocabulary: str = tokens.VOCABULARY) -> DataFrame:
    """One row per row of ``df``: doc_id, n_tokens, n_tokens_edited, chars_edited, chars_encoded.

    n_tokens is the count of the whole text, n_tokens_edited that after the script's edits, found by encoding
    chars_encoded characters beyond those of the first count; chars_edited is the edited text's length. A null text
    counts as empty. Rows are independent; extra columns are not read; memory is bounded by one text and its tree."""

    def batches(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in it:
            out = []
            for text in b.column(1).to_pylist():
                tree = CountTree(text or "", vocabulary)
                before, first = tree.total, tree.encoded_chars
                for share, taken, new in script:
                    at = int(tree.length * share)
                    tree.edit(at, at + taken, new)
                out.append((before, tree.total, tree.length, tree.encoded_chars - first))
            cols = [pa.array([r[k] for r in out], pa.int64()) for k in range(4)]
            yield pa.RecordBatch.from_arrays([b.column(0), *cols], ["doc_id", "n_tokens", "n_tokens_edited", "chars_edited", "chars_encoded"])

    rows = df.select(col(id_col).cast("long").alias("doc_id"), col(text_col).alias("text"))
    return rows.mapInArrow(batches, "doc_id long, n_tokens long, n_tokens_edited long, chars_edited long, chars_encoded long")


def total_tokens(df: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row: documents and tokens of the table."""
    return counts(df, id_col, text_col, script=()).agg(F.count("*").alias("documents"), F.coalesce(F.sum("n_tokens"), F.lit(0)).alias("tokens"))
