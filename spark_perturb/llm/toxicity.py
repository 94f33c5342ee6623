"""Toxicity by a learnt lexicon: Levenshtein automata over a trie, and context windows around what they find."""

from __future__ import annotations

import math
import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from spark_perturb.llm.common import col, fresh, remainder, written

#: Bounds of the labelled sample a model is fitted on: the rows with the least hash of their id, per class.
TOXIC_ROWS, CLEAN_ROWS = 4000, 8000
#: Terms: the least log-odds and toxic settings of each; documents that settle a near miss.
MIN_LOG_ODDS, MIN_DOCS, SEEN = 2.5, 3, 8
#: Candidate terms up to which their list is broadcast; more are joined by an exchange.
MOST_LISTED = 200_000
THRESHOLD = 0.7
WINDOW = 8
_EDGE = re.compile(r"^[\W_]+|[\W_]+$")
#: Marks that open or close a quotation, and words that report speech (ours).
QUOTES = "\"'“”„‟«»‹›‘’‚"
REPORTING = frozenset("said says wrote writes called calls quote quoted word term slur dijo dice llamó sagte schrieb nannte dit disait écrit appelé".split())


def words_of(text: str) -> list[str]:
    """Lower-case words between white space."""
    return text.lower().split()


def bare(word: str) -> str:
    """The word without marks at its ends."""
    return word if word.isalnum() else _EDGE.sub("", word)


def reach(term: str) -> int:
    """Edits allowed for a term of this length."""
    return 0 if len(term) < 4 else 1 if len(term) < 9 else 2


class FuzzyLexicon:
    """The Levenshtein automaton of a word run against a trie of terms, the other way round: one automaton accepts
    all words within reach of any term. Its states are sets of (trie node, edits so far), made when first needed and
    forgotten when there are too many."""

    MOST_STATES = 100_000

    def __init__(self, terms: list[str]) -> None:
        self.terms = sorted(set(terms))
        self.next: list[dict[str, int]] = [{}]
        self.end: list[int] = [-1]
        self.most: list[int] = [0]  # edits that some term below allows
        for k, term in enumerate(self.terms):
            node = 0
            self.most[0] = max(self.most[0], reach(term))
            for c in term:
                if c not in self.next[node]:
                    self.next[node][c] = len(self.next)
                    self.next.append({})
                    self.end.append(-1)
                    self.most.append(0)
                node = self.next[node][c]
                self.most[node] = max(self.most[node], reach(term))
            self.end[node] = k
        self.letters = frozenset("".join(self.terms))
        self._forget()

    def _forget(self) -> None:
        self.states: list[frozenset] = []
        self.numbers: dict[frozenset, int] = {}
        self.moves: list[dict[str, int]] = []
        self.accepts: list[tuple[int, int] | None] = []
        self.dead = self._number(frozenset())
        self.start = self._number(self._skip({(0, 0)}))

    def _skip(self, items: set) -> frozenset:
        """With letters of terms left out, and only the least edits for each node."""
        todo, best = list(items), {}
        while todo:
            node, e = todo.pop()
            if e <= self.most[node] and e < best.get(node, 99):
                best[node] = e
                todo.extend((child, e + 1) for child in self.next[node].values())
        return frozenset(best.items())

    def _number(self, state: frozenset) -> int:
        if (n := self.numbers.get(state)) is None:
            n = self.numbers[state] = len(self.states)
            self.states.append(state)
            self.moves.append({})
            found = [(e, self.end[i]) for i, e in state if self.end[i] >= 0 and e <= reach(self.terms[self.end[i]])]
            self.accepts.append((min(found)[1], min(found)[0]) if found else None)
        return n

    def _move(self, state: int, c: str) -> int:
        out = set()
        for node, e in self.states[state]:
            if (child := self.next[node].get(c)) is not None:
                out.add((child, e))
            out.add((node, e + 1))
            out.update((child, e + 1) for child in self.next[node].values())
        n = self.moves[state][c] = self._number(self._skip(out))
        return n

    def match(self, word: str) -> tuple[int, int] | None:
        """(term number, edits) of the nearest term within its reach, the first in order of ties."""
        if len(self.states) > self.MOST_STATES:
            self._forget()
        state, letters = self.start, self.letters
        for c in word:
            if c not in letters:
                c = "\0"  # one letter that no term has stands for all
            nxt = self.moves[state].get(c)
            state = self._move(state, c) if nxt is None else nxt
            if state == self.dead:
                return None
        return self.accepts[state]


@dataclass
class Model:
    """weights: of (term, edits); bias: log-odds of a document without a match; near: share of a
    term's weight that near misses without a weight of their own have."""

    terms: list[str] = field(default_factory=list)
    weights: dict[tuple[str, int], float] = field(default_factory=dict)
    bias: float = -3.0
    near: float = 0.5

    def weight(self, hit: tuple[str, int]) -> float:
        if (found := self.weights.get(hit)) is None:
            found = self.near * self.weights.get((hit[0], 0), 0.0)
        return found


class Scorer:
    """Scores texts with a model; remembers what it has found for a bounded number of words."""

    CACHE = 300_000

    def __init__(self, model: Model) -> None:
        self.model, self.lexicon, self.seen = model, FuzzyLexicon(model.terms), {}

    def find(self, word: str) -> tuple[str, int] | None:
        try:
            return self.seen[word]
        except KeyError:
            hit = self.lexicon.match(bare(word))
            found = None if hit is None else (self.lexicon.terms[hit[0]], hit[1])
            if len(self.seen) >= self.CACHE:
                self.seen.clear()
            self.seen[word] = found
            return found

    def hits(self, words: list[str]) -> dict[str, tuple[str, int]]:
        find = self.find
        return {w: f for w in set(words) if (f := find(w)) is not None}

    @staticmethod
    def context(words: list[str], at: int, hits: dict) -> float:
        """Weight of one occurrence: less where it stands in quotation marks or after a reporting word, more where
        the window holds other terms."""
        word, before, after = words[at], words[max(0, at - WINDOW) : at], words[at + 1 : at + 1 + WINDOW]
        quoted = word[0] in QUOTES and word.rstrip(".,;:!?")[-1:] in QUOTES
        opened = sum(w[0] in QUOTES for w in before) > sum(w.rstrip(".,;:!?")[-1:] in QUOTES for w in before)
        closed = any(w.rstrip(".,;:!?")[-1:] in QUOTES for w in after)
        reported = any(bare(w) in REPORTING for w in before[-3:])
        weight = 0.35 if quoted or opened and closed else 0.7 if reported else 1.0
        return weight * (1.25 if any(w in hits for w in before + after) else 1.0)

    def score(self, text: str) -> float:
        words = words_of(text)
        hits = self.hits(words)
        total = self.model.bias
        if hits:
            best: dict[str, float] = {}
            for at, w in enumerate(words):
                if (hit := hits.get(w)) is not None and (weight := self.model.weight(hit)) > 0:
                    value = weight * self.context(words, at, hits)
                    best[hit[0]] = max(value, best.get(hit[0], 0.0))
            total += sum(best.values())
        return 1 / (1 + math.exp(-max(-30.0, min(30.0, total))))


def _document_frequencies(it: Iterator[pa.RecordBatch], found) -> Iterator[pa.RecordBatch]:
    """Sums within a partition: key -> documents of either class that hold it."""
    counts = (Counter(), Counter())
    for b in it:
        for toxic, text in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
            counts[toxic].update(found(text or ""))
    for toxic in (0, 1):
        keys = list(counts[toxic])
        yield pa.RecordBatch.from_arrays([pa.array([toxic] * len(keys), pa.int32()), pa.array(keys, pa.string()), pa.array([counts[toxic][k] for k in keys], pa.int64())], ["toxic", "key", "n"])


def training_rows(docs: DataFrame, labels: DataFrame, id_col: str, text_col: str, fold: int = 1, folds: int = 3) -> DataFrame:
    """(toxic, text) of the bounded sample: labelled rows outside the held-out fold, by the least hash of the id. Of
    documents that share an id the one with the least text counts, so the bound holds for rows as well."""
    known = labels.filter((remainder("doc_id", folds) != fold) & F.col("toxic").isin(0, 1)).groupBy("doc_id").agg(F.max("toxic").alias("toxic"))
    parts = [known.filter(F.col("toxic") == t).orderBy(F.xxhash64("doc_id"), "doc_id").limit(n) for t, n in ((1, TOXIC_ROWS), (0, CLEAN_ROWS))]
    side = F.broadcast(parts[0].unionByName(parts[1]).select(F.col("doc_id").alias("__label_id"), F.col("toxic").cast("int").alias("toxic")))
    rows = docs.select(col(id_col).alias("__id"), F.coalesce(col(text_col), F.lit("")).alias("text")).join(side, F.col("__id") == F.col("__label_id"))
    return rows.groupBy("__id").agg(F.max("toxic").alias("toxic"), F.min("text").alias("text")).select("toxic", "text")


def fit(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> Model:
    """Terms are words far more frequent among toxic documents; then every match at every number of edits gets its
    own log-odds, so a near miss that clean documents hold as well has no weight. Without rows of both classes the
    model finds nothing."""
    rows = written(training_rows(docs, labels, id_col, text_col), "toxicity-sample")
    sizes = {r["toxic"]: r["n"] for r in rows.groupBy("toxic").agg(F.count("*").alias("n")).collect()}
    n_tox, n_clean = sizes.get(1, 0), sizes.get(0, 0)
    if not n_tox or not n_clean:
        return Model()

    def counted(found, among: DataFrame | None = None) -> DataFrame:
        """(key, tox, clean): documents of either class that hold a key; ``among`` keeps keys that begin with its terms."""
        sums = rows.mapInArrow(lambda it: _document_frequencies(it, found), "toxic int, key string, n long")
        if among is not None:
            sums = sums.join(among, F.substring_index("key", "\t", 1) == F.col("term"), "left_semi")
        return sums.groupBy("key").agg(F.sum(F.when(F.col("toxic") == 1, F.col("n")).otherwise(0)).alias("tox"), F.sum(F.when(F.col("toxic") == 0, F.col("n")).otherwise(0)).alias("clean"))

    def odds(tox, clean):
        return np.log((tox + 0.5) / (n_tox + 1)) - np.log((clean + 0.5) / (n_clean + 1))

    log_odds = F.log((F.col("tox") + 0.5) / (n_tox + 1)) - F.log((F.col("clean") + 0.5) / (n_clean + 1))
    common = counted(lambda text: {b for w in set(words_of(text)) if len(b := bare(w)) >= 3}).filter(F.col("tox") + F.col("clean") >= MIN_DOCS)
    common = written(common, "toxicity-words")
    tests = max(1, common.count())
    candidates = common.filter((F.col("tox") >= MIN_DOCS) & (log_odds >= MIN_LOG_ODDS)).select(F.col("key").alias("term"))

    def settings(text: str) -> set[str]:
        words = [""] + [bare(w) for w in words_of(text)] + [""]
        return {f"{words[k]}\t{words[k - 1]}\t{words[k + 1]}" for k in range(1, len(words) - 1) if len(words[k]) >= 3}

    # a passage that copies repeat counts once: what counts is in how many settings a word stands
    term = F.substring_index("key", "\t", 1)
    # a candidate has three toxic documents of the bounded sample, and its word is short: such a list can be broadcast
    listed = F.broadcast(candidates) if candidates.count() <= MOST_LISTED else candidates
    seen = counted(settings, listed).withColumn("term", term).groupBy("term").agg(F.count(F.when(F.col("tox") > 0, 1)).alias("tox"), F.count(F.when(F.col("clean") > 0, 1)).alias("clean"))
    share = n_tox / (n_tox + n_clean)
    tox, clean = F.col("tox").cast("double"), F.col("clean").cast("double")
    # minus the logarithm of a bound on the chance that so many of a word's settings are toxic without a cause
    a = tox / (tox + clean)
    unlikely = (tox + clean) * (a * F.log(a / share) + F.when(a < 1, (1 - a) * F.log((1 - a) / (1 - share))).otherwise(0.0))
    passed = seen.filter((tox >= MIN_DOCS) & (a > share) & (unlikely >= math.log(2 * tests)) & (log_odds >= MIN_LOG_ODDS))
    terms = sorted(r["term"] for r in passed.select("term").collect())
    if not terms:
        return Model()
    flat = Model(terms)

    def matched(text: str, held=[]) -> set[str]:  # noqa: B006  one scorer for each worker
        if not held:
            held.append(Scorer(flat))
        return {f"{t}\t{e}" for t, e in held[0].hits(words_of(text)).values()} or {""}

    bias, exact, near = -3.0, {}, {}
    for r in counted(matched).collect():
        if not r["key"]:
            bias = max(-4.0, min(-1.0, math.log((r["tox"] + 0.5) / (r["clean"] + 0.5))))
            continue
        name, edits = r["key"].split("\t")
        (near if int(edits) else exact)[name, int(edits)] = (r["tox"], r["clean"])
    weights = {k: max(0.0, float(odds(*v))) for k, v in exact.items()}
    # a near miss that clean documents hold says what it has been seen to say; any other, half of what its term says
    for key, (tox, clean) in near.items():
        if clean:
            own = float(odds(tox, clean))
            weights[key] = own if tox + clean >= SEEN and own >= MIN_LOG_ODDS else 0.0
    return Model(terms, weights, bias)


def scores(df: DataFrame, model: Model, text_col: str = "text", score_col: str = "score") -> DataFrame:
    """``df`` with its toxicity score (0 to 1); a column of that name is an error. Null and empty texts get the score of a text without a match. Whole
    texts are scored; rows are independent, so repeats, ties and extra columns change nothing."""

    if score_col.lower() in map(str.lower, df.columns):
        raise ValueError(f"there is a column {score_col} already")

    @F.pandas_udf("double")
    def scored(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
        scorer = Scorer(model)
        for texts in batches:
            yield pd.Series([scorer.score(t or "") for t in texts], dtype="float64")

    return df.withColumn(score_col, scored(col(text_col)))


def toxicity_report(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """doc_id, held_out, score, predicted for every document; see :func:`fit` and :func:`scores`."""
    scored = scores(docs.select("doc_id", "text"), fit(docs, labels))
    return scored.select("doc_id", F.coalesce(remainder("doc_id", 3) == 1, F.lit(False)).alias("held_out"), "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"))


def drop_toxic(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """The rows of ``docs`` that score below the threshold, with all columns."""
    (score,) = fresh(docs, "toxicity")
    return scores(docs, fit(docs, labels), score_col=score).filter(col(score) < THRESHOLD).drop(score)
