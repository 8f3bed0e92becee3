"""Toxicity of texts whose words may be disguised.

1. A character trigram model is counted over all documents.
2. Disguised strings (digits or signs inside words, letters dealt out with spaces or signs, letters repeated) become lattices of the letters
   that each sign may stand for; Viterbi decoding under the model picks the likeliest word.
3. The restored text's words give features (the word, and its first four to six letters).  Features that labelled
   toxic documents share are weighted by logistic regression; the score is the probability.

Labels are learnt from a sample of at most ``max_labelled`` labelled documents (fewest hash first), the only sample taken.

Cases: null and empty texts have no features and get the intercept's score; null labels are ignored, repeated ones averaged;
rows with null ids are scored; with labels of one kind only every score is that kind's smoothed share, without any 0.
"""

from __future__ import annotations

import math
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from bandspark.llm.common import blob, doc_text, held_out, saved, small_batches, summed, table

# fixed values: the letters that a sign may stand for
STANDS_FOR = {"0": "o", "1": "il", "2": "z", "3": "e", "4": "a", "5": "s", "6": "g", "7": "t", "8": "b", "9": "g", "@": "a", "$": "s", "!": "i", "|": "il", "+": "t", "(": "c", "€": "e"}
# fixed values: how likely a sign is noise that stands for nothing
NOISE = {"(": 0.3, "|": 0.1, "+": 0.1, "!": 0.05, "$": 0.002, "@": 0.002}
_SIGNS = re.escape("".join(STANDS_FOR))
# Each way starts only where a word or a run of letters does and goes on without looking back, so that any text takes linear time.
_DISGUISED = re.compile(
    rf"(?<![^\W_])(?:[^\W\d_](?P<gap>[ .\-_*])(?:[^\W\d_]|[{_SIGNS}])(?:(?P=gap)(?:[^\W\d_]|[{_SIGNS}]))+)(?![^\W_])"  # letters dealt out
    rf"|(?<!\S)\S*?[{_SIGNS}][^\W\d_]\S*+"  # signs inside words
    r"|(?<![^\W\d_])[^\W\d_]*?(?P<same>[^\W\d_])(?P=same){2}[^\W\d_]*+"  # letters repeated
    r"|(?<![^\W\d_])[^\W\d_]++(?:[.\-_*][^\W\d_]++){2,}+"  # parts joined by signs
)
_TRIPLE = re.compile(r"(.)\1\1")
N = 28  # edge, 26 letters, any other letter
_EDGE, _OTHER = 0, 27
_CODE = np.zeros(256, np.int64)
_CODE[97:123] = np.arange(1, 27)
_CODE[65:91] = np.arange(1, 27)
_CODE[128:] = _OTHER
_STRIP = ".,;:!?#$%&*|()\"'-_[]{}<>~^=+@/\\"


_RUN = re.compile(r"(.)\1*", re.S)


def code(c: str) -> int:
    return ord(c) - 96 if "a" <= c <= "z" else _OTHER if c.isalpha() else _EDGE


def trigram_counts(batch: pa.RecordBatch) -> np.ndarray:
    out = np.zeros(N**3)
    data, _ = blob(batch["text"])
    for k in range(0, len(data) - 2, 1 << 19):
        x = _CODE[data[k : k + (1 << 19) + 2]]
        out += np.bincount((x[:-2] * N + x[1:-1]) * N + x[2:], minlength=N**3)
    return out


class CharModel:
    """Trigram log probabilities, mixed with those of bigrams and single letters."""

    def __init__(self, counts: np.ndarray):
        c = counts.reshape(N, N, N)
        single = (c.sum((0, 1)) + 1) / (c.sum() + N)
        two = (c.sum(0) + 5 * single) / (c.sum((0, 2)) + 5)[:, None]
        three = (c + 5 * two[None]) / (c.sum(2) + 5)[:, :, None]
        self.log = np.log(three).tolist()

    def decode(self, word: str) -> str:
        """The likeliest letters of a lattice: each sign's letters, or none where it may be noise; each long run of letters once or twice."""
        log = self.log
        best = {(_EDGE, _EDGE): (0.0, None)}  # by the last two letters: log probability, and the options taken, the last one first
        for m in _RUN.finditer(word.lower()):
            c, n = m.group(1), len(m.group())
            drop = NOISE.get(c)
            keep = math.log(1 - drop) if drop else 0.0
            options = [(x * k, keep) for x in STANDS_FOR.get(c, c) for k in ((1, 2) if n > 2 else (n,))]
            if drop:
                options.append(("", math.log(drop)))
            after: dict = {}
            for (a, b), (p, path) in best.items():
                for option, q in options:
                    x, y = a, b
                    q += p
                    for letter in option:
                        z = code(letter)
                        q += log[x][y][z]
                        x, y = y, z
                    if (x, y) not in after or after[x, y][0] < q:
                        after[x, y] = (q, (path, option))
            best = after
        path = max(((p + log[a][b][_EDGE], k, path) for k, ((a, b), (p, path)) in enumerate(best.items())), key=lambda x: x[:2])[2]
        out = []
        while path:
            path, option = path
            out.append(option)
        return "".join(reversed(out))


class Restorer:
    def __init__(self, model: CharModel):
        self.model, self.known = model, {}

    def _one(self, m: re.Match) -> str:
        whole = m.group(0)
        got = self.known.get(whole)
        if got is None:
            gap = m.group("gap")
            core = whole.replace(gap, "") if gap else whole
            core = core.strip(".,;:?\"'#%&*-_")
            if not any(c.isalpha() for c in core):
                got = whole
            else:
                core = re.sub(r"(?<=[^\W\d_])[.\-_*](?=[^\W\d_])", "", core)
                got = self.model.decode(core.rstrip("!$+|("))
            if len(self.known) > 50_000:
                self.known.clear()
            self.known[whole] = got
        return got

    def restore(self, text: str) -> str:
        return _DISGUISED.sub(self._one, text)


def features(word: str) -> list[str]:
    """Of a lowered word without signs at its ends."""
    return ["=" + word, *(word[:k] for k in (4, 5, 6) if len(word) > k)] if len(word) > 2 else []


def words(text: str) -> set[str]:
    return {w.strip(_STRIP) for w in set(text.lower().split())}


#: signs that stand for no letter: a word of letters between them is no disguise
_ENDS = "".join(c for c in _STRIP if c not in STANDS_FOR)

# three or more signs or letters with spaces between them
_SPACED = re.compile(r"(?<!\S)\S \S \S(?!\S)")


class Features:
    """Features of restored texts.

    What is disguised within a word is restored once for each word that a worker meets, and whole texts are searched
    only for letters dealt out with spaces, which is the same as to restore every text and then take its words.
    """

    def __init__(self, model: CharModel, most: int = 150_000):
        self.restorer, self.known, self.most = Restorer(model), {}, most

    def _of(self, raw: str) -> tuple[str, ...]:
        got = self.known.get(raw)
        if got is None:
            if len(self.known) > self.most:
                self.known.clear()
            word = raw.strip(_ENDS)
            found = {word} if word.isalpha() and not _TRIPLE.search(word) else words(self.restorer.restore(raw))
            got = self.known[raw] = tuple(f for w in found for f in features(w))
        return got

    def of(self, text: str) -> set[str]:
        if _SPACED.search(text):
            text = self.restorer.restore(text)
        known, out = self.known, set()
        for raw in set(text.lower().split()):
            got = known.get(raw)
            out.update(self._of(raw) if got is None else got)
        return out


class Weights:
    """Feature weights and the intercept."""

    def __init__(self, weight: dict[str, float], bias: float):
        self.weight, self.bias = weight, bias


class Scorer(Features):
    """Probabilities of texts; of each known word only the features that have a weight are kept."""

    def __init__(self, model: CharModel, weights: Weights):
        super().__init__(model)
        self.weight, self.bias = weights.weight, weights.bias

    def _of(self, raw: str) -> tuple[str, ...]:
        got = self.known[raw] = tuple(f for f in super()._of(raw) if f in self.weight)
        return got

    def score(self, text: str) -> float:
        s = self.bias + sum(self.weight[f] for f in self.of(text))
        return float(1 / (1 + np.exp(-np.clip(s, -40, 40))))


def logistic(rows: list[list[int]], y: np.ndarray, n: int, ridge: float = 0.01, rounds: int = 400) -> tuple[np.ndarray, float]:
    """Weights and intercept for lists of features that are there; Adam on the whole sample, weights from zero up.

    Rows of the rarer kind weigh more, by the fourth root of the ratio.
    """
    weight = np.where(y > 0, ((len(y) - y.sum() + 1) / (y.sum() + 1)) ** 0.25, 1.0)
    row = np.repeat(np.arange(len(rows)), [len(r) for r in rows])
    col = np.array([x for r in rows for x in r], np.int64)
    w, b = np.zeros(n), np.log((y.sum() + 0.5) / (len(y) - y.sum() + 0.5))
    m, v = np.zeros(n + 1), np.zeros(n + 1)
    for k in range(1, rounds + 1):
        p = 1 / (1 + np.exp(-np.clip(b + np.bincount(row, w[col], len(rows)), -40, 40)))
        e = (p - y) * weight / weight.sum()
        g = np.append(np.bincount(col, e[row], n) + ridge / len(y) * w, e.sum())
        m, v = 0.9 * m + 0.1 * g, 0.999 * v + 0.001 * g * g
        step = 0.1 * (m / (1 - 0.9**k)) / (np.sqrt(v / (1 - 0.999**k)) + 1e-10)
        w, b = np.maximum(w - step[:n], 0), b - step[n]
    return w, float(b)


def train(docs: DataFrame, labels: DataFrame, label: str = "toxic", folds: int = 5, max_labelled: int = 20_000) -> tuple[CharModel, Weights]:
    """docs: (doc_id, text).  What reaches the driver: trigram counts, and of the sample the features of toxic documents that pass the test, with their lists."""
    spark = docs.sparkSession
    model = CharModel(summed(docs.select("text"), trigram_counts, N**3))
    shared = spark.sparkContext.broadcast(model)
    marks = labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col(label).cast("double").alias("y")).where("doc_id IS NOT NULL AND y IS NOT NULL").groupBy("doc_id").agg((F.avg("y") >= 0.5).cast("int").alias("y"))
    there = docs.select("doc_id").where(~held_out(folds) & F.col("doc_id").isNotNull()).distinct()
    chosen = marks.join(there, "doc_id").orderBy(F.xxhash64("doc_id"), "doc_id").limit(max_labelled)
    sample = saved(docs.join(F.broadcast(saved(chosen, "sample")), "doc_id"), "labelled")  # at most max_labelled ids

    def listed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        each = Features(shared.value)
        for b in small_batches(batches):
            found = [sorted(each.of(t)) for t in b["text"].to_pylist()]
            yield pa.RecordBatch.from_arrays([b["y"], pa.array(found, pa.list_(pa.string()))], ["y", "f"])

    found = saved(sample.select("y", "text").repartition(64).mapInArrow(listed, "y int, f array<string>"), "features")
    n, good = found.agg(F.count("*"), F.sum("y")).first()
    if not n or not 0 < good < n:
        return model, Weights({}, -40.0 if not n else float(np.log((good + 0.5) / (n - good + 0.5))))
    # features that toxic documents have at least four times as often as others, by how many they are
    counted = found.select("y", F.explode("f").alias("f")).groupBy("f").agg(F.sum("y").alias("hit"), F.count("*").alias("all"))
    lift = (F.col("hit") + 0.1) / good / ((F.col("all") - F.col("hit") + 0.5) / (n - good))
    gain = F.col("hit") * F.log(lift)  # chance alone gives many features below this
    best = counted.where((F.col("hit") >= 3) & (lift > 4) & (gain > float(np.log(n)) + 4))
    names = sorted(r[0] for r in best.select("f").collect())
    number = {f: k for k, f in enumerate(names)}
    table_ = spark.sparkContext.broadcast(number)

    def numbered(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield pa.RecordBatch.from_arrays([b["y"], pa.array([[table_.value[f] for f in fs if f in table_.value] for fs in b["f"].to_pylist()], pa.list_(pa.int32()))], ["y", "f"])

    rows = found.mapInArrow(numbered, "y int, f array<int>").collect()
    w, b = logistic([list(r[1]) for r in rows], np.array([r[0] for r in rows], float), len(names))
    return model, Weights({f: float(x) for f, x in zip(names, w, strict=True) if x > 0.01}, b)


def score_toxicity(docs: DataFrame, labels: DataFrame, label: str = "toxic", folds: int = 5, threshold: float = 0.5, **options) -> DataFrame:
    """(doc_id, held_out, score, predicted) per row of docs; fold 0 is never learnt from."""
    docs = doc_text(docs)
    scorer = docs.sparkSession.sparkContext.broadcast(train(docs, labels, label, folds, **options))

    def scored(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        each = Scorer(*scorer.value)
        for b in small_batches(batches):
            s = np.array([each.score(t) for t in b["text"].to_pylist()])
            yield pa.RecordBatch.from_arrays([b["doc_id"], b["held_out"], pa.array(s, pa.float64()), pa.array((s >= threshold).astype(np.int32))], ["doc_id", "held_out", "score", "predicted"])

    return docs.withColumn("held_out", held_out(folds)).select("doc_id", "held_out", "text").mapInArrow(scored, "doc_id long, held_out boolean, score double, predicted int")


def without_toxic(docs: DataFrame, labels: DataFrame, threshold: float = 0.5, **options) -> DataFrame:
    """The rows of docs, all columns, that score below the threshold."""
    scorer = docs.sparkSession.sparkContext.broadcast(train(doc_text(docs), labels, **options))

    def kept(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        each = Scorer(*scorer.value)
        for b in small_batches(batches):
            yield b.filter(pa.array([each.score(t or "") < threshold for t in b["text"].to_pylist()], pa.bool_()))

    return docs.mapInArrow(kept, docs.schema)


def restored(docs: DataFrame, model: CharModel) -> DataFrame:
    """(doc_id, text, restored) per row."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def make(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        restorer = Restorer(shared.value)
        for b in batches:
            yield pa.RecordBatch.from_arrays([b["doc_id"], b["text"], pa.array([restorer.restore(t) for t in b["text"].to_pylist()], pa.string())], ["doc_id", "text", "restored"])

    return doc_text(docs).mapInArrow(make, "doc_id long, text string, restored string")


def op7_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return score_toxicity(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


QUERIES = {"op7_toxicity": op7_toxicity}
ORACLE: dict[str, str] = {}
