"""Toxicity by a support vector machine on a gapped subsequence string kernel with Nyström landmarks.

A text is judged by its units: words, long words as overlapping windows of
characters, and runs of single characters as one unit. Two units are alike by the
subsequences of three characters that they share, each with weight DECAY per
character that it spans, up to SPAN; so gaps and inserted characters cost little.
Each unit is mapped to its kernel values with landmark units, whitened (Nyström),
and a linear support vector machine is trained on labelled sentences: of a toxic
training text the sentence units that look worst, of others all kinds and the worst.
A text's margin is its worst unit's, and the share of toxic training texts at that margin
makes it a score.

What was learnt is linear in the kernel with few landmarks, so it collapses into
one table of weights for character triples; scoring needs that table only.
"""

from __future__ import annotations

import re
from array import array
from collections import Counter
from collections.abc import Callable, Iterator
from dataclasses import dataclass
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from malleon.llm.runtime import local_rows, ship, text_of, tidy

THRESHOLD = 0.7
#: The bounded sample that the classifier is fitted on: labelled texts of each class, in order of a hash of the id.
TRAIN_TOXIC, TRAIN_OTHER = 1_500, 3_000
#: Bytes of a training text at most, so that what the fitting task gathers is bounded in bytes too; longer labelled texts teach nothing.
TRAIN_BYTES = 1 << 15
#: Words whose margins a task keeps.
WORDS_KEPT = 500_000
#: Rows that the machine is trained on at a time, so that no copy of all is made.
BLOCK = 4_096
LANDMARKS = 320
WIDTH, DECAY, SPAN = 8, 0.6, 5
#: Units taken from a toxic training text at most, and the least log likelihood ratio of a suspicious stretch.
WITNESSES, SURE, STRETCH = 8, 8.0, 6
#: Times that the machine is trained, each time with new hard cases.
ROUNDS = 5
_SHAPES = [(a, b) for a, b in combinations(range(1, SPAN), 2)]
_SYMBOLS = 64
_WEIGHTS = np.repeat([DECAY ** (b + 1) for _, b in _SHAPES], WIDTH).astype(np.float32)
#: Signs that stand for letters.
_STANDS_FOR = str.maketrans({"0": "o", "1": "i", "3": "e", "4": "a", "5": "s", "7": "t", "@": "a", "$": "s", "!": "i"})
_SENTENCE = re.compile(r"(?<=[.!?;])\s+|\n+")
_RUN = re.compile(r"\S{3,}")
_BEGIN = "\x01"
_EDGE = "\"'()[]{}<>.,;:?*_-|#~`"


def units_of_word(word: str) -> list[str]:
    """The units of one word, lower case, without signs at its ends; a mark stands for where the word begins."""
    bare = word.lower() if word.isalpha() else word.lower().strip(_EDGE).translate(_STANDS_FOR)
    if len(bare) < 3:
        return []
    bare = _BEGIN + bare
    if len(bare) <= WIDTH:
        return [bare]
    return [bare[i : i + WIDTH] for i in range(len(bare) - WIDTH + 1)]


def _spelled(words: list[str]) -> list[str]:
    """Runs of three and more single characters, joined."""
    return _RUN.findall("".join([w if len(w) == 1 else " " for w in words]))


def sentences(text: str) -> list[str]:
    return [s for s in _SENTENCE.split(text) if s]


def features(units: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """Triples of each unit: codes (0 where there is none) and values. A unit's values are its triples' weights over their norm, as if no triple occurred twice."""
    flat = np.frombuffer("".join([u.ljust(WIDTH + SPAN, "\0") for u in units]).encode("utf-32-le"), "<u4").astype(np.int32).reshape(-1, WIDTH + SPAN)
    raw = np.where((flat >= 97) & (flat <= 122), flat - 96, np.where(flat == 0, 0, 27 + flat % 36))
    columns = []
    for a, b in _SHAPES:
        z = raw[:, b : WIDTH + b]
        columns.append(np.where(z > 0, (raw[:, :WIDTH] * _SYMBOLS + raw[:, a : WIDTH + a]) * _SYMBOLS + z, 0))
    code = np.concatenate(columns, axis=1)
    value = np.where(code > 0, _WEIGHTS, np.float32(0))
    norm = np.sqrt((value * value).sum(1, keepdims=True))
    return code, np.divide(value, norm, out=np.zeros_like(value), where=norm > 0)


def kernel(a: list[str], b: list[str]) -> np.ndarray:
    """Kernel of every unit in a with every unit in b. b: landmarks, so few."""
    code, value = features(b)
    used = np.unique(code[value > 0])
    place = np.zeros(_SYMBOLS**3, np.int32)
    place[used] = np.arange(1, len(used) + 1)
    rows = np.zeros((len(used) + 1, len(b)), np.float32)
    for j in range(len(b)):
        real = value[j] > 0
        np.add.at(rows[:, j], place[code[j][real]], value[j][real])
    out = np.zeros((len(a), len(b)), np.float32)
    for at in range(0, len(a), 4096):
        code, value = features(a[at : at + 4096])
        for i in range(code.shape[1]):
            out[at : at + 4096] += rows[place[code[:, i]]] * value[:, i, None].astype(np.float32)
    return out


@dataclass(frozen=True)
class Model:
    """weights: of each character triple; a unit's margin is its features' product with them plus bias; knots, levels: margins and the share of toxic texts there, both ascending."""

    weights: np.ndarray
    bias: float
    knots: np.ndarray
    levels: np.ndarray

    def margins(self, units: list[str]) -> np.ndarray:
        out = np.empty(len(units))
        for at in range(0, len(units), 8192):
            code, value = features(units[at : at + 8192])
            out[at : at + 8192] = (self.weights[code] * value).sum(1) + self.bias
        return out

    def score(self, margin: float) -> float:
        """The share at the margin, and a little of a logistic curve, so that of two margins the greater has the greater score."""
        return float(0.98 * np.interp(margin, self.knots, self.levels) + 0.02 / (1 + np.exp(-np.clip(margin, -40, 40))))


class Scorer:
    """Scores texts; keeps the margins of words that it has seen, in two generations: when the younger is full it becomes the older, and words that are met again return from there."""

    def __init__(self, model: Model):
        self.model = model
        self.words: dict[str, float] = {}
        self.older: dict[str, float] = {}

    def learn(self, words: set[str]) -> None:
        """Makes sure that these words' margins are in the younger generation; those of new words are found at once."""
        if len(self.words) > WORDS_KEPT // 2:
            self.older, self.words = self.words, {}
        missing = [w for w in words if w not in self.words]
        new = [w for w in missing if w not in self.older]
        self.words.update((w, self.older[w]) for w in missing if w in self.older)
        units = [(w, u) for w in new for u in units_of_word(w)]
        worst: dict[str, float] = {}
        for (w, _), m in zip(units, self.model.margins([u for _, u in units]).tolist(), strict=True):
            if m > worst.get(w, -np.inf):
                worst[w] = m
        bias = self.model.bias
        self.words.update((w, worst.get(w, bias)) for w in new)

    def margins(self, texts: list[str]) -> list[float]:
        """Each text's worst unit."""
        out = []
        for at in range(0, len(texts), 64):
            split = [t.split() for t in texts[at : at + 64]]
            self.learn(set().union(*split))
            for words in split:
                worst = max(map(self.words.__getitem__, words), default=self.model.bias)
                out.append(max([worst, *(m for s in _spelled(words) for m in self.model.margins(units_of_word(s)).tolist())]))
        return out


def _text_units(text: str) -> set[str]:
    """The units of all sentences; what is spelled out by single characters stays within a sentence."""
    out: set[str] = set()
    for sentence in sentences(text):
        words = sentence.split()
        for w in [*set(words), *_spelled(words)]:
            out.update(units_of_word(w))
    return out


def _whitened(units: list[str], marks: list[str], whiten: np.ndarray) -> np.ndarray:
    """The units' kernel values with the landmarks, whitened, and a last column of ones for the bias."""
    out = np.ones((len(units), whiten.shape[1] + 1))
    for at in range(0, len(units), BLOCK):
        out[at : at + BLOCK, :-1] = kernel(units[at : at + BLOCK], marks) @ whiten
    return out


def _svm(x: np.ndarray, y: np.ndarray, cost: np.ndarray, rounds: int = 30) -> np.ndarray:
    """Linear support vector machine with squared hinge loss, by Newton steps; the last weight is the bias. x, whose last column is ones, is used up."""
    root = np.sqrt(cost)
    x *= root[:, None]
    y = y * root
    w = np.zeros(x.shape[1])
    for _ in range(rounds):
        inside = np.flatnonzero(y * (x @ w) < cost)
        gram, right = np.eye(len(w)), np.zeros(len(w))
        for at in range(0, len(inside), BLOCK):
            i = inside[at : at + BLOCK]
            xs = x[i]
            gram += xs.T @ xs
            right += xs.T @ y[i]
        fresh = np.linalg.solve(gram, right)
        if np.abs(fresh - w).max() < 1e-6:
            break
        w = fresh
    return w


def _monotone(margin: np.ndarray, y: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Isotonic shares of toxic texts by margin: neighbours in order of margin are pooled until shares ascend. Some texts' toxic words are beyond what was learnt; unlike a logistic curve this lets them not flatten the rest."""
    order = np.argsort(margin, kind="stable")
    pools: list[list[float]] = []  # least and greatest margin, toxic texts, texts
    for m, t in zip(margin[order].tolist(), y[order].tolist(), strict=True):
        pools.append([m, m, float(t), 1.0])
        while len(pools) > 1 and (pools[-2][2] * pools[-1][3] >= pools[-1][2] * pools[-2][3] or pools[-2][1] == pools[-1][0]):
            _, high, toxic, n = pools.pop()
            pools[-1] = [pools[-1][0], high, pools[-1][2] + toxic, pools[-1][3] + n]
    # few texts do not make a share of 0 or 1
    share = np.maximum.accumulate([(t + 0.25) / (n + 1) for _, _, t, n in pools])
    knots = np.array([x for low, high, _, _ in pools for x in (low, high)])
    return knots, np.repeat(share, 2)


def fit(texts: list[str], labels: list[int], landmarks: int = LANDMARKS, seed: int = 7) -> Model:
    """A model from labelled texts. Without texts of either class every text gets the share of toxic ones."""
    y = np.array(labels)
    share = float(np.clip(y.mean() if len(y) else 0.5, 0.01, 0.99))
    flat = Model(np.zeros(_SYMBOLS**3, np.float32), 0.0, np.zeros(1), np.full(1, share))
    if not len(y) or y.min() == y.max():
        return flat
    number: dict[str, int] = {}
    per_text = [np.array([number.setdefault(u, len(number)) for u in sorted(_text_units(t))], np.int32) for t in texts]
    names = list(number)
    del number
    if not names:
        return flat
    n_bad, n_good = int(y.sum()), int(len(y) - y.sum())
    # How surely a stretch of STRETCH characters occurs oftener in toxic texts (a log likelihood ratio); a unit is as suspicious as its worst stretch.
    stretch: dict[str, int] = {}
    found, ends = array("i"), array("q", [0])
    for u in names:
        found.extend([stretch.setdefault(u[i : i + STRETCH], len(stretch)) for i in range(max(1, len(u) - STRETCH + 1))])
        ends.append(len(found))
    stretches, of_unit, begin = len(stretch), np.frombuffer(found, np.int32), np.frombuffer(ends, np.int64)[:-1]
    del stretch
    many = np.diff(begin, append=len(of_unit))
    seen = np.zeros((2, stretches))
    for units, label in zip(per_text, y.tolist(), strict=True):
        k = many[units]
        seen[label][np.unique(of_unit[np.repeat(begin[units] - np.cumsum(k) + k, k) + np.arange(k.sum())])] += 1
    share_bad, n = n_bad / len(y), seen.sum(0)
    log_part = lambda k, p: np.where(k > 0, k * np.log(np.maximum(k, 1e-9) / np.maximum(n, 1) / p), 0.0)
    ratio = np.where(seen[1] > share_bad * n, log_part(seen[1], share_bad) + log_part(seen[0], 1 - share_bad), -1.0)
    suspicion = np.maximum.reduceat(ratio[of_unit], begin)
    sure = max(SURE, float(np.log(stretches)))

    def worst(of: np.ndarray) -> list[tuple[int, float]]:
        """Each text's worst unit, -1 for none, by a value for each unit."""
        return [(int(u[of[u].argmax()]), float(of[u].max())) if len(u) else (-1, -np.inf) for u in per_text]

    rng = np.random.default_rng(seed)
    bad, good, pool = [], [], []
    for units, (top, _), label in zip(per_text, worst(suspicion), y.tolist(), strict=True):
        if label:
            likely = units[suspicion[units] >= sure]
            bad += likely[np.argsort(-suspicion[likely], kind="stable")][:WITNESSES].tolist()
        elif len(units):
            pool += rng.choice(units, 3).tolist()
            good.append(top)
    if not bad:
        return flat
    good = [u for u in good if suspicion[u] < sure] + pool
    first, base, hard = list(bad), list(good), Counter()
    for _ in range(ROUNDS):
        # Landmarks: the oftenest witnesses, other texts' units that looked worst, and any of theirs.
        common = [u for u, _ in Counter(bad).most_common(landmarks // 2)]
        common += [u for u, _ in hard.most_common(landmarks // 4)]
        others = rng.permutation(np.unique(pool))[: max(0, landmarks - len(common))].tolist()
        marks = [names[i] for i in sorted({*common, *others})]
        values, vectors = np.linalg.eigh(kernel(marks, marks).astype(np.float64))
        keep = values > 1e-6 * values.max()
        whiten = vectors[:, keep] / np.sqrt(values[keep])
        code, value = features(marks)
        units = [*bad, *base, *hard]
        sign = np.array([1.0] * len(bad) + [-1.0] * (len(units) - len(bad)))
        cost = np.where(sign > 0, min(40.0, 4.0 * (len(units) - len(bad)) / len(bad)), np.array([4.0] * (len(bad) + len(base)) + [4.0 + 4.0 * n for n in hard.values()]))
        w = _svm(_whitened([names[u] for u in units], marks, whiten), sign, cost)
        alpha = whiten @ w[:-1]
        weights = np.zeros(_SYMBOLS**3)
        for j in range(len(marks)):
            np.add.at(weights, code[j], alpha[j] * value[j])
        model = Model(weights.astype(np.float32), float(w[-1]), np.zeros(1), np.zeros(1))
        # Units anew: each toxic text's worst one if it looks bad, and other texts' worst ones as hard cases.
        tops = worst(model.margins(names))
        bad = first + [u for (u, m), label in zip(tops, y, strict=True) if label and m > 0]
        hard.update(u for (u, m), label in zip(tops, y, strict=True) if not label and u >= 0 and m > -0.7)
    knots, levels = _monotone(np.array([m if u >= 0 else model.bias for u, m in tops]), y)
    return Model(model.weights, model.bias, knots, levels)


def training_table(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", toxic: int = TRAIN_TOXIC, other: int = TRAIN_OTHER) -> DataFrame:
    """(text, toxic) of at most so many labelled rows of each class, none of them held out, in order of a hash of the id.

    Ids are chosen first, so that only chosen texts move; of texts, only those of at
    most TRAIN_BYTES. A label that is null or neither 0 nor 1 is none, and an id with
    both labels is toxic; a null text is empty. Rows that share an id are all taken,
    up to twice the bound in all, in order of the hash, the id and the text.
    """
    known = labels.select(F.col(id_col).alias("key"), F.col("toxic").cast("int").alias("toxic")).where("key IS NOT NULL AND toxic IN (0, 1)")
    known = known.where(~held_out(F.col("key"))).groupBy("key").agg(F.max("toxic").alias("toxic"))
    short = docs.where(F.octet_length(text_of(text_col)) <= TRAIN_BYTES)
    known = known.join(short.select(F.col(id_col).alias("key")), "key", "left_semi")
    part = lambda label, n: known.where(F.col("toxic") == label).orderBy(F.xxhash64("key"), "key").limit(n)
    chosen = part(1, toxic).unionByName(part(0, other)).collect()  # at most toxic + other rows
    table = local_rows(docs.sparkSession, chosen, known.schema)
    rows = short.select(F.col(id_col).alias("key"), text_of(text_col).alias("text")).join(F.broadcast(table), "key")
    return rows.orderBy(F.xxhash64("key"), "key", "text").limit(2 * (toxic + other)).select("text", "toxic")


def training_rows(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", toxic: int = TRAIN_TOXIC, other: int = TRAIN_OTHER) -> list:
    """The rows of training_table, gathered by the driver; train does without."""
    return training_table(docs, labels, id_col, text_col, toxic, other).collect()


def held_out(ident: Column) -> Column:
    return F.crc32(F.encode(ident.cast("string"), "UTF-8")) % 3 == 1


def train(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> Model:
    """Fits the model on the bounded sample of training_table, in one task: only what was learnt comes to the driver."""
    ship(docs.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows = sorted((toxic, text) for b in batches for text, toxic in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True))
        labels, texts = [y for y, _ in rows], [t for _, t in rows]
        del rows
        model = fit(texts, labels)
        yield pa.RecordBatch.from_pylist([{"weights": model.weights.tobytes(), "bias": model.bias, "knots": model.knots.tolist(), "levels": model.levels.tolist()}])

    learnt = training_table(docs, labels, id_col, text_col).repartition(1).mapInArrow(tidy(run), "weights binary, bias double, knots array<double>, levels array<double>").collect()
    if not learnt:  # no rows, no task
        return fit([], [])
    [row] = learnt
    return Model(np.frombuffer(row.weights, np.float32), row.bias, np.array(row.knots), np.array(row.levels))


def _scored(model: Model, spark) -> Callable[[], Callable[[pa.Array], list[float]]]:
    """What gives each task a scorer of its own. Spark hands tasks to idle workers in turn, so scorers that outlived their task would fill every worker of an executor."""
    ship(spark)
    shared = spark.sparkContext.broadcast(model)

    def task() -> Callable[[pa.Array], list[float]]:
        scorer = Scorer(shared.value)
        return lambda texts: [scorer.model.score(m) for m in scorer.margins([t or "" for t in texts.to_pylist()])]

    return task


def classify(df: DataFrame, model: Model, id_col: str = "doc_id", text_col: str = "text", threshold: float = THRESHOLD) -> DataFrame:
    """One row per input row: id, held_out, score, predicted (1 if score >= threshold).

    A null text is empty; the empty text has the score of having no units. A null id
    is not held out. Repeated rows give repeated results; an empty table gives none.
    """
    task = _scored(model, df.sparkSession)
    source = df.select(F.col(id_col).alias("id"), F.coalesce(held_out(F.col(id_col)), F.lit(False)).alias("held_out"), text_of(text_col).alias("text"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        scores = task()
        for batch in batches:
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(scores(batch.column(2)), pa.float64())], ["id", "held_out", "score"])

    out = source.mapInArrow(tidy(run), f"id {source.schema['id'].dataType.simpleString()}, held_out boolean, score double")
    return out.select(F.col("id").alias(id_col), "held_out", "score", (F.col("score") >= threshold).cast("int").alias("predicted"))


def clean(df: DataFrame, model: Model, text_col: str = "text", threshold: float = THRESHOLD) -> DataFrame:
    """df without the rows whose text scores threshold or more; rows and columns are otherwise as they came."""
    task, at = _scored(model, df.sparkSession), df.columns.index(text_col)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        scores = task()
        for batch in batches:
            yield batch.filter(pa.array([s < threshold for s in scores(batch.column(at))]))

    return df.mapInArrow(tidy(run), df.schema)
