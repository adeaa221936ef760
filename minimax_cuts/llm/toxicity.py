"""Toxicity by a weighted finite-state pattern grammar over clauses.

A lexical transducer turns words into symbols with weights: insults (whole words
and word beginnings, learned from labelled texts), threats (weights learned where
the texts have them often enough), targets, negations, reporting words, plain
words, clause ends.  Three transducers read the symbols of a clause: an open
negation scales the words in its reach, reported speech scales what follows it,
and a target, once named, is remembered.  Their composition is one table of
states; along its path insults and threats are summed with the scales of its
transitions, and the final weights of the state at the clause's end say what they
count for: a threat without a target counts nothing, an insult with one counts
more.  So a text's score comes from matched clauses: their sum, their largest,
their number and their density, through a logistic function fitted on the labelled
texts.

Training is bounded: at most ``max_rows`` labelled rows of each class, those of
the smallest hashes of their ids.  A pattern is learned if ``min_share`` of the
toxic texts have it (four at least), so there are no more than 1 / ``min_share``
times the patterns of a text.  Labels, languages, sources and ids are no
inputs of a score.

Defined cases: null or empty texts have no clauses and get the score of no
evidence; a label that is null is no label; rows that repeat an id are scored one
by one; without labels of both classes nothing is learned and the threats alone
count; an empty table gives an empty result; other columns are not read.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import lean, smallest_hashes, text_of

SYMBOL = re.compile(r"[^\W\d_]+(?:['’][^\W\d_]+)?|[.,;:!?…\n]")

# fixed values: closed word classes in English, German, French and Spanish
TARGETS = frozenset("you your yours you're u ur yourself they them their she her he him his du dich dir dein deine ihr euch sie er tu toi te ton ta vous votre vos il elle eux tú ti usted ustedes tus él ella ellos".split())
NEGATIONS = frozenset("not no never don't doesn't isn't aren't ain't wasn't without nor nicht kein keine nie niemals ohne ne pas jamais sans aucun nunca jamás sin ningún".split())
REPORTING = frozenset("said says say wrote writes called calls quoted reported told claimed claims sagte sagt schrieb nannte behauptete dit disait écrit appelé prétend dijo dice escribió llamó".split())
THREATS = frozenset("kill hurt destroy murder beat punch stab shoot burn strangle töten umbringen schlagen verletzen erschießen tuer frapper détruire brûler matar golpear destruir quemar".split())
CLAUSE_ENDS = frozenset(".;!?…\n")

PLAIN, INSULT, THREAT, TARGET, NEGATION, REPORT, END = range(7)
NEGATION_REACH, NEGATED_SCALE, REPORTED_SCALE = 3, 0.4, 0.6


@dataclass(frozen=True)
class Transducer:
    """``step[state][symbol]`` is the next state and the scale of the symbol's weight; state 0 starts a clause.

    ``final[state]`` scales a clause that ends there: its insults, its threats.
    """

    step: tuple[tuple[tuple[int, float], ...], ...]
    final: tuple[tuple[float, float], ...] = ()

    def ends(self) -> tuple[tuple[float, float], ...]:
        return self.final or ((1.0, 1.0),) * len(self.step)

    def __matmul__(self, other: Transducer) -> Transducer:
        """Composition: both read the same symbols, states are pairs (this one's times the other's number), scales multiply."""
        n = len(other.step)
        pairs = [[(p * n + q, a * b) for (p, a), (q, b) in zip(mine, theirs, strict=True)] for mine in self.step for theirs in other.step]
        return Transducer(tuple(map(tuple, pairs)), tuple((a * c, b * d) for a, b in self.ends() for c, d in other.ends()))


def negation(reach: int = NEGATION_REACH, scale: float = NEGATED_SCALE) -> Transducer:
    """State n: the next n words are under a negation."""
    return Transducer(tuple(tuple((reach if x == NEGATION else 0 if x == END else max(0, n - 1), scale if n else 1.0) for x in range(END + 1)) for n in range(reach + 1)))


TARGET_FACTOR = 1.25


def switch(on: int, scale: float, final: tuple[tuple[float, float], ...] = ()) -> Transducer:
    """State 1 from the symbol ``on`` to the clause's end; scales what follows."""
    return Transducer(tuple(tuple((0 if x == END else 1 if x == on else n, scale if n else 1.0) for x in range(END + 1)) for n in (0, 1)), final)


def target() -> Transducer:
    """Without a target a threat counts nothing; with one an insult counts more."""
    return switch(TARGET, 1.0, ((1.0, 0.0), (TARGET_FACTOR, TARGET_FACTOR)))


CONTEXT = negation() @ switch(REPORT, REPORTED_SCALE) @ target()
THREAT_WEIGHT = 2.5
#: So often in the sample, a threat has the weight that the labels give it.
SEEN_OFTEN = 20
PREFIXES = range(3, 9)


@dataclass
class Grammar:
    """Insult weights by whole word (``word$``) and by word beginning, and the logistic function over clause features."""

    insults: dict[str, float] = field(default_factory=dict)
    threats: dict[str, float] = field(default_factory=lambda: dict.fromkeys(THREATS, THREAT_WEIGHT))
    coefficients: np.ndarray = field(default_factory=lambda: np.array([-4.0, 1.0, 0.0, 0.5, 0.0, 0.0]))

    def __post_init__(self):
        self._known: dict[str, tuple[int, float]] = {}

    def insult(self, word: str) -> float:
        """The heaviest pattern of the word, 0 if none."""
        get = self.insults.get
        return max([get(word + "$", 0.0), *(get(word[:n], 0.0) for n in PREFIXES if n <= len(word))])

    def symbol(self, word: str) -> tuple[int, float]:
        """The lexical transducer: symbol and weight of a word."""
        known = self._known.get(word)
        if known is None:
            heavy = self.insult(word)
            if heavy:
                known = INSULT, heavy
            elif word in self.threats:
                known = THREAT, self.threats[word]
            else:
                known = (TARGET if word in TARGETS else NEGATION if word in NEGATIONS else REPORT if word in REPORTING else PLAIN), 0.0
            if len(self._known) > 200_000:
                self._known.clear()
            self._known[word] = known
        return known

    def features(self, text: str) -> tuple[float, ...]:
        """Sum, density, maximum and number of the matched clauses; text length."""
        total = largest = insults = threats = 0.0
        state = matched = words = 0
        step, final, seen = CONTEXT.step, CONTEXT.ends(), {}
        for token in [*SYMBOL.findall(text.lower()), "."]:
            if token in CLAUSE_ENDS:
                if insults or threats:
                    clause = insults * final[state][0] + threats * final[state][1]
                    if clause:
                        total, largest, matched = total + clause, max(largest, clause), matched + 1
                    insults = threats = 0.0
                state = 0
                continue
            if token in ",:":
                continue
            words += 1
            symbol, weight = self.symbol(token)
            state, scale = step[state][symbol]
            if weight:
                if symbol == INSULT:
                    # said again it adds less: junk repeats one word many times
                    seen[token] = again = seen.get(token, 0) + 1
                    insults += weight * scale / again
                else:
                    threats += weight * scale
        return total, 10.0 * total / (words + 10.0), largest, float(matched), math.log1p(words) / 4.0

    def score(self, text: str) -> float:
        z = float(np.dot(self.coefficients, (1.0, *_squash(self.features(text)))))
        return 1.0 / (1.0 + math.exp(-max(-40.0, min(40.0, z))))


def _squash(x: tuple[float, ...]) -> tuple[float, ...]:
    return math.log1p(x[0]), math.log1p(x[1]), math.log1p(x[2]), math.log1p(x[3]), x[4]


def fit_logistic(x: np.ndarray, y: np.ndarray, ridge: float = 0.05, rounds: int = 60) -> np.ndarray:
    """Coefficients, intercept first, by Newton steps with a ridge on all but the intercept."""
    x = np.hstack([np.ones((len(x), 1)), x])
    w = np.zeros(x.shape[1])
    penalty = ridge * np.eye(x.shape[1])
    penalty[0, 0] = 1e-6
    for _ in range(rounds):
        p = 1.0 / (1.0 + np.exp(-np.clip(x @ w, -30, 30)))
        step = np.linalg.solve((x * (p * (1 - p) + 1e-9)[:, None]).T @ x + penalty, x.T @ (y - p) - penalty @ w)
        w += np.clip(step, -3, 3)
        if np.abs(step).max() < 1e-6:
            break
    return w


def _pattern_counts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Of (text, label): per pattern the words and texts of either class; the totals under the empty pattern."""
    for batch in batches:
        words, texts = (Counter(), Counter()), (Counter(), Counter())
        for text, label in zip(batch.column(0), batch.column(1).to_pylist(), strict=True):
            count = Counter(s for s in SYMBOL.findall(text.as_py().lower()) if s[0].isalpha())
            mine: Counter = Counter()
            for word, n in count.items():
                mine[word + "$"] += n
                for k in PREFIXES:
                    if k <= len(word):
                        mine[word[:k]] += n
            mine[""] = sum(count.values())
            words[label].update(mine)
            texts[label].update(mine.keys())
        patterns = list(words[0].keys() | words[1].keys())
        counts = [pa.array([c[p] for p in patterns], pa.int64()) for c in (*words, *texts)]
        yield pa.RecordBatch.from_arrays([pa.array(patterns, pa.string()), *counts], names=["pattern", "clean_words", "toxic_words", "clean_texts", "toxic_texts"])


def _learn(sample: DataFrame, min_share: float, min_weight: float) -> Grammar:
    schema = "pattern string, clean_words long, toxic_words long, clean_texts long, toxic_texts long"
    names = schema.replace(" string", "").replace(" long", "").split(", ")
    counts = sample.mapInArrow(lean(_pattern_counts), schema).groupBy("pattern").agg(*[F.sum(c).alias(c) for c in names[1:]])
    total = counts.where("pattern = ''").first()
    if total is None or not total.toxic_texts or not total.clean_texts:
        return Grammar()
    rate = F.log((F.col("toxic_words") + 0.5) / (total.toxic_words + 1)) - F.log((F.col("clean_words") + 0.5) / (total.clean_words + 1))
    expected = (F.col("clean_words") + 0.5) / (total.clean_words + 1) * total.toxic_words
    least = max(4.0, min_share * total.toxic_texts)
    chosen = (
        counts.withColumn("weight", rate)
        .where((F.col("pattern") != "") & (F.col("weight") >= min_weight) & (F.col("toxic_texts") >= least))
        .where(F.col("toxic_words") - expected >= 4 * F.sqrt(expected + 1))
    )
    found = {r.pattern: (min(float(r.weight), 6.0), r.toxic_words) for r in chosen.collect()}
    threats = dict.fromkeys(THREATS, THREAT_WEIGHT)
    seen = counts.withColumn("weight", rate).where(F.col("pattern").isin([f"{w}$" for w in THREATS]) & (F.col("clean_words") + F.col("toxic_words") >= SEEN_OFTEN))
    threats |= {r.pattern[:-1]: max(0.0, min(float(r.weight), 6.0)) for r in seen.collect()}
    return Grammar({p: w for p, (w, n) in found.items() if not _explained(p, w, n, found)}, threats)


def _explained(pattern: str, weight: float, words: int, found: dict[str, tuple[float, int]]) -> bool:
    """Whether a longer pattern of no less weight takes four fifths of its toxic words: it is the one meant."""
    longer = (q for q in found if len(q) > len(pattern) and q.startswith(pattern))
    return any(found[q][0] >= weight and found[q][1] >= 0.8 * words for q in longer)


def _feature_rows(grammar: Grammar):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = [_squash(grammar.features(t.as_py())) for t in batch.column(0)]
            columns = [pa.array([r[i] for r in rows], pa.float64()) for i in range(5)]
            yield pa.RecordBatch.from_arrays([batch.column(1), *columns], names=["label", "a", "b", "c", "d", "e"])

    return run


def train(
    docs: DataFrame, labels: DataFrame, use: Column | None = None, id_col: str = "doc_id", text_col: str = "text", label_col: str = "toxic",
    max_rows: int = 8000, min_share: float = 0.03, min_weight: float = 2.5,
) -> Grammar:
    """Learns the insults and the logistic function from at most ``max_rows`` labelled rows of each class.

    ``use`` is a predicate over the id: which labels may be learned from.
    """
    chosen = labels.select(F.col(id_col), F.col(label_col).cast("int").alias("__label")).where(F.col("__label").isin(0, 1) & F.col(id_col).isNotNull())
    if use is not None:
        chosen = chosen.where(use)
    of_class = {r["__label"]: r["count"] for r in chosen.groupBy("__label").count().collect()}
    picked = [smallest_hashes(chosen.where(F.col("__label") == v), id_col, max_rows, of_class.get(v, 0)) for v in (0, 1)]
    # no more than 2 * max_rows rows of two numbers
    few = F.broadcast(picked[0].unionByName(picked[1]).withColumnRenamed(id_col, "__id"))
    sample = docs.join(few, docs[id_col] == few["__id"]).select(text_of(text_col).alias("text"), F.col("__label").alias("label"))
    sample = sample.dropDuplicates(["text", "label"]).persist()
    try:
        grammar = _learn(sample, min_share, min_weight)
        rows = sample.mapInArrow(lean(_feature_rows(grammar)), "label int, a double, b double, c double, d double, e double").toArrow()
    finally:
        sample.unpersist()
    y = rows.column(0).to_numpy()
    if len(y) and 0 < y.sum() < len(y):
        grammar.coefficients = fit_logistic(np.stack([rows.column(i).to_numpy() for i in range(1, 6)], axis=1), y)
    return grammar


def score(docs: DataFrame, grammar: Grammar, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per document: id, ``score``."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            scores = [grammar.score(t.as_py()) for t in batch.column(1)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(scores, pa.float64())], names=[id_col, "score"])

    rows = docs.select(F.col(id_col).cast("long").alias(id_col), text_of(text_col).alias("text"))
    return rows.mapInArrow(lean(run), f"`{id_col}` long, score double")


def drop_toxic(docs: DataFrame, grammar: Grammar, text_col: str = "text", threshold: float = 0.5) -> DataFrame:
    """The rows scored below the threshold, with all their columns."""
    at = docs.columns.index(text_col)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            stay = [grammar.score(t.as_py() or "") < threshold for t in batch.column(at)]
            yield batch.filter(pa.array(stay, pa.bool_()))

    return docs.mapInArrow(lean(run), docs.schema)
