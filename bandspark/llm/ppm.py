"""Language-model scores by prediction by partial matching.

The pretrained model is a trie of byte contexts of up to ``LONG`` bytes, counted over the training documents; its symbols are the 256 byte
values and the edge of a text.  The part of contexts of up to two symbols has at most 257**3 leaves whatever the corpus, and is broadcast.
The leaves of longer contexts are all kept, dealt by the last three symbols of their context: shards
of documents report the leaves they hold with their counts, a task per shard of contexts builds its part of the trie, and the
probabilities return to the shards that asked.  A context gives each symbol seen in it its count over the total plus the number of distinct symbols (escape method C); the rest
goes to the next shorter context, from which symbols already seen are excluded.  The last resort is uniform.  Probabilities of
one context sum to one, and a text's score is that of its bytes and its end; the logarithm of each travels in steps of 0.00001.

``adaptive`` scores a text by a trie that learns as it goes instead.

The base score needs each word's count in the whole training set: shards of documents report their distinct words, counts are summed by word,
and return to the shards that asked; a word's rows are as many as there are shards, not documents, and a word of all shards is split at run time.

Cases: null or empty text has one token, its end; rows with null ids are scored and belong to the training set by the checksum of
an empty text; repeated ids are rows of their own; without training documents the base score takes c = N = V = 0.
"""

from __future__ import annotations

from collections import defaultdict
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from bandspark.llm.common import blob, discard, doc_text, held_out, row_ranges, saved, table
from bandspark.llm.ngram_join import word_hashes

LONG = 6
A = 257  # symbols: 0 the edge of a text, then the byte values
ORDER = 2


class Trie:
    """A byte-context trie that learns as it reads; escape method C, exclusion of symbols seen in longer contexts."""

    def __init__(self, order: int = 4):
        self.order, self.seen = order, defaultdict(lambda: defaultdict(int))

    def probability(self, context: bytes, symbol: int) -> float:
        """Of a byte, or of 256 for the end."""
        p, excluded = 1.0, set()
        for k in range(min(self.order, len(context)), -1, -1):
            node = self.seen.get(context[len(context) - k :])
            if not node:
                continue
            open_ = {s: c for s, c in node.items() if s not in excluded}
            total, kinds = sum(open_.values()), len(open_)
            if not kinds:
                continue
            if symbol in open_:
                rest = 257 - len(excluded) - kinds
                return p * open_[symbol] / (total + (kinds if rest else 0))
            p *= kinds / (total + kinds)
            excluded |= open_.keys()
        return p / (257 - len(excluded))

    def learn(self, context: bytes, symbol: int) -> None:
        for k in range(min(self.order, len(context)) + 1):
            self.seen[context[len(context) - k :]][symbol] += 1

    def code_length(self, text: bytes, learn: bool = True) -> float:
        """log10 of the probability of the text and its end."""
        out = 0.0
        for k in range(len(text) + 1):
            s, c = text[k] if k < len(text) else 256, text[max(0, k - self.order) : k]
            out += np.log10(self.probability(c, s))
            if learn:
                self.learn(c, s)
        return float(out)


def _symbols(data: np.ndarray, starts: np.ndarray) -> np.ndarray:
    """Symbols with LONG edges before each row and after the last one."""
    n = len(starts) - 1
    out = np.zeros(len(data) + LONG * (n + 1), np.int16)
    place = np.arange(len(data)) + np.repeat(LONG * (np.arange(n) + 1), np.diff(starts))
    out[place] = data
    out[place] += 1
    return out


def _codes(symbols: np.ndarray, order: int, scored: np.ndarray) -> np.ndarray:
    """Each scored symbol after the order symbols before it, as one number."""
    n = len(symbols) - LONG
    code = np.zeros(n, np.int64 if order > 2 else np.int32)
    for k in range(LONG - order, LONG + 1):
        code *= A
        code += symbols[k : n + k]
    return code[scored]


def _scored(starts: np.ndarray) -> np.ndarray:
    """Places of the codes that count: each row's bytes and the edge after them."""
    size = np.diff(starts) + 1
    first = starts[:-1] - starts[0] + LONG * np.arange(len(size))
    return np.repeat(first - (np.cumsum(size) - size), size) + np.arange(size.sum())


class Model:
    """log10 probabilities of symbols: rows for known contexts of ORDER, then one for each context of one less."""

    def __init__(self, codes: np.ndarray, counts: np.ndarray):
        p = np.full((1, A), 1 / A)
        self.row = np.zeros(A**ORDER, np.int32)
        for k in range(ORDER + 1):  # contexts of k symbols
            code = codes % A ** (k + 1)
            known, index = np.unique(code // A, return_inverse=True)
            dense = np.zeros((len(known), A), np.float64)
            np.add.at(dense, (index, code % A), counts)
            if k < ORDER:
                full = p[np.arange(A**k) % max(1, A ** (k - 1))] if k else p  # unknown contexts: the shorter one's row
                full[known] = self._mixed(dense, full[known])
                p = full
            else:
                rows = self._mixed(dense, p[known % A ** (ORDER - 1)])
                self.row[:] = len(known) + np.arange(A**ORDER) % A ** (ORDER - 1)
                self.row[known] = np.arange(len(known))
                self.log = np.log10(np.concatenate([rows, p])).astype(np.float32).ravel()

    @staticmethod
    def _mixed(counts: np.ndarray, shorter: np.ndarray) -> np.ndarray:
        seen = counts > 0
        total, kinds = counts.sum(1, keepdims=True), seen.sum(1, keepdims=True)
        rest = np.where(seen, 0, shorter)
        left = rest.sum(1, keepdims=True)
        escape = np.where(left > 0, kinds, 0)
        return (counts + escape * rest / np.maximum(left, 1e-300)) / (total + escape)

    def short(self, codes: np.ndarray) -> np.ndarray:
        """log10 probabilities after the last ORDER symbols of the context."""
        return self.log[self.row[(codes // A) % A**ORDER] * A + codes % A].astype(float)

    def lengthened(self, codes: np.ndarray, counts: np.ndarray) -> np.ndarray:
        """log10 probabilities of rising codes of LONG symbols and one more, given all counted codes whose contexts share their last ORDER + 1 symbols."""
        p = before = None
        for k in range(ORDER + 1, LONG + 1):
            here, index = np.unique(codes % A ** (k + 1), return_inverse=True)
            n = np.bincount(index, counts, len(here))
            less = 10 ** self.short(here) if p is None else p[np.searchsorted(before, here % A**k)]
            first = np.flatnonzero(np.diff(here // A, prepend=-1))
            of = np.repeat(np.arange(len(first)), np.diff(np.append(first, len(here))))
            total, kinds = np.add.reduceat(n, first), np.add.reduceat((n > 0).astype(float), first)
            left = np.maximum(1 - np.add.reduceat(np.where(n > 0, less, 0), first), 1e-9)
            escape = np.where(kinds < A, kinds, 0)
            some = total > 0
            lower = np.where(some, escape / np.maximum(total + escape, 1) / left, 1)
            p = np.where(n > 0, n / np.maximum(total + escape, 1)[of], less * lower[of])
            before = here
        return np.log10(np.maximum(p[index], 1e-300))

    def score(self, data: np.ndarray, starts: np.ndarray, answer=None) -> np.ndarray:
        """Of each row; answer gives the log10 probabilities of rising codes, and is asked once."""
        out = np.zeros(len(starts) - 1)
        known, _ = leaves(data, starts)
        log = (answer or self.short)(known)
        for a, b in row_ranges(starts):
            part, at = data[starts[a] : starts[b]], starts[a : b + 1] - starts[a]
            codes, index = np.unique(_codes(_symbols(part, at), LONG, _scored(at)), return_inverse=True)
            p = log[np.searchsorted(known, codes)][index]
            ends = np.cumsum(np.diff(at) + 1)
            out[a:b] = np.add.reduceat(p, ends - np.diff(at) - 1)
        return out


def leaves(data: np.ndarray, starts: np.ndarray, learnt: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """The distinct codes of LONG symbols and one more, rising, and how often each stands in rows that are learnt."""
    known, counts, wait = np.zeros(0, np.int64), np.zeros(0, np.int64), []
    ranges = list(row_ranges(starts))
    for k, (a, b) in enumerate(ranges):
        at = starts[a : b + 1] - starts[a]
        codes = _codes(_symbols(data[starts[a] : starts[b]], at), LONG, _scored(at)) * 2
        if learnt is not None:
            codes += np.repeat(learnt[a:b], np.diff(at) + 1)
        codes.sort()
        first = np.flatnonzero(np.diff(codes >> 1, prepend=-1))
        wait.append((codes[first] >> 1, np.add.reduceat(codes & 1, first)))
        if len(wait) == 8 or k == len(ranges) - 1:
            every = np.sort(np.concatenate([known, *(c for c, _ in wait)]))
            every = every[np.diff(every, prepend=-1) > 0]
            n = np.zeros(len(every), np.int64)
            for c, m in [(known, counts), *wait]:
                n[np.searchsorted(every, c)] += m
            known, counts, wait = every, n, []
    return known, counts


def _dealt(codes: np.ndarray, shards: int) -> tuple[np.ndarray, np.ndarray]:
    """The order of codes by shard of their last ORDER + 1 context symbols, and where shards start in it."""
    x = ((codes // A) % A ** (ORDER + 1)).astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)
    to = ((x >> np.uint64(32)) % np.uint64(shards)).astype(np.int32)
    order = np.argsort(to, kind="stable")
    return order, np.searchsorted(to[order], np.arange(shards + 1))


def _packed(x: np.ndarray, width: int = 8) -> bytes:
    """Numbers as planes of their bytes, which compress."""
    return pa.compress(x.astype(f"<i{width}").view(np.uint8).reshape(-1, width).T.tobytes(), "zstd", asbytes=True)


def _unpacked(x: bytes, n: int, width: int = 8) -> np.ndarray:
    return np.frombuffer(pa.decompress(x, width * n, "zstd", asbytes=True), np.uint8).reshape(width, n).T.copy().view(f"<i{width}").ravel()


#: a log10 probability travels as a whole number of these
_STEP = 1e-5


def _counted(order: int):
    """Counts of the codes of a partition, summed before they leave it."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codes, counts, wait = np.zeros(0, np.int64), np.zeros(0, np.int64), []

        def merge():
            nonlocal codes, counts, wait
            every = np.concatenate([codes, *(u for u, _ in wait)])
            weight = np.concatenate([counts, *(c for _, c in wait)])
            codes, index = np.unique(every, return_inverse=True)
            counts, wait = np.bincount(index, weight, len(codes)).astype(np.int64), []

        for batch in batches:
            data, starts = blob(batch["text"])
            for a, b in row_ranges(starts):
                at = starts[a : b + 1] - starts[a]
                u, c = np.unique(_codes(_symbols(data[starts[a] : starts[b]], at), order, _scored(at)), return_counts=True)
                wait.append((u.astype(np.int64), c))
                if len(wait) == 8:
                    merge()
        merge()
        for k in range(0, len(codes), 100_000):
            yield pa.RecordBatch.from_pydict({"code": codes[k : k + 100_000], "n": counts[k : k + 100_000]})

    return count


def train(docs: DataFrame) -> Model:
    """The part of contexts of up to ORDER symbols.  docs: (text).  Counts cover all of them; at most 257**3 leaves reach the driver."""
    short = docs.select("text").mapInArrow(_counted(ORDER), "code long, n long").groupBy("code").agg(F.sum("n").alias("n")).toArrow()
    return Model(short["code"].to_numpy().astype(np.int64), short["n"].to_numpy().astype(float))


SCHEMA = "doc_id long, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double"


def score_documents(docs: DataFrame, modulus: int = 10, shard_bytes: int = 8 << 20) -> DataFrame:
    """(doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score) per row of docs."""
    spark = docs.sparkSession
    docs = doc_text(docs).withColumn("held_out", held_out(modulus))
    model = spark.sparkContext.broadcast(train(docs.where("NOT held_out")))  # at most 257**3 numbers
    size, train_docs = docs.agg(F.sum(F.octet_length("text")), F.sum((~F.col("held_out")).cast("long"))).first()
    n = max(1, -(-(size or 0) // shard_bytes))
    base = docs.select(F.pmod(F.xxhash64("doc_id", "text"), F.lit(n)).cast("int").alias("shard"), "doc_id", "held_out", "text").repartition(n, "shard")

    def report(t: pa.Table) -> pa.Table:
        h, k = word_hashes(*blob(t["text"]))
        words, index = np.unique(h, return_inverse=True)
        learnt = np.repeat(~t["held_out"].to_numpy(), k)
        return pa.table({"word": words.view(np.int64), "shard": pa.array(np.full(len(words), t["shard"][0].as_py(), np.int32)), "n": np.bincount(index, learnt, len(words)).astype(np.int64)})

    counts = saved(base.groupBy("shard").applyInArrow(report, "word long, shard int, n long"), "words")
    totals = saved(counts.groupBy("word").agg(F.sum("n").alias("c")), "totals")
    total, kinds = totals.agg(F.sum("c"), F.sum((F.col("c") > 0).cast("long"))).first()
    ends = int(train_docs or 0)
    total, kinds = int(total or 0) + ends, int(kinds or 0) + (ends > 0)
    low = total + 0.1 * (kinds + 1)
    told = saved(counts.join(totals, "word").select("shard", "word", "c"), "told")
    discard(counts, totals)

    def ask(t: pa.Table) -> pa.Table:
        data, starts = blob(t["text"])
        known, counts = leaves(data, starts, ~t["held_out"].to_numpy())
        order, at = _dealt(known, n)
        rows = [(k, order[at[k] : at[k + 1]]) for k in range(n) if at[k] < at[k + 1]]
        return pa.table({
            "part": pa.array([k for k, _ in rows], pa.int32()), "shard": pa.array([t["shard"][0].as_py()] * len(rows), pa.int32()), "size": pa.array([len(x) for _, x in rows], pa.int32()),
            "codes": pa.array([_packed(np.diff(known[x], prepend=0)) for _, x in rows], pa.binary()), "counts": pa.array([_packed(counts[x]) for _, x in rows], pa.binary()),
        })

    def reply(t: pa.Table) -> pa.Table:
        size = t["size"].to_pylist()
        codes = np.concatenate([np.cumsum(_unpacked(x.as_py(), k)) for x, k in zip(t["codes"], size, strict=True)])
        counts = np.concatenate([_unpacked(x.as_py(), k) for x, k in zip(t["counts"], size, strict=True)])
        log = np.zeros(len(codes), np.float32)
        few = ((codes // A) % A ** (ORDER + 1) * 0x9E3779B1 >> 20) % 8  # contexts of the part that are looked at together
        for k in range(8):
            at = np.flatnonzero(few == k)
            if len(at):
                every, index = np.unique(codes[at], return_inverse=True)
                log[at] = model.value.lengthened(every, np.bincount(index, counts[at], len(every)))[index]
        ends = np.cumsum(size)
        return pa.table({"part": t["part"], "shard": t["shard"], "log": pa.array([_packed(np.rint(log[e - k : e] / _STEP), 4) for e, k in zip(ends, size, strict=True)], pa.binary())})

    asked = base.groupBy("shard").applyInArrow(ask, "part int, shard int, size int, codes binary, counts binary")
    replies = saved(asked.repartition(n, "part").groupBy("part").applyInArrow(reply, "part int, shard int, log binary"), "contexts")

    def score(t: pa.Table, known: pa.Table) -> pa.Table:
        replied = known.filter(known["part"].is_valid())
        log = {k: x for k, x in zip(replied["part"].to_pylist(), replied["log"], strict=True)}
        known = known.filter(known["word"].is_valid())

        def answer(codes: np.ndarray) -> np.ndarray:
            order, at = _dealt(codes, n)
            out = np.zeros(len(codes))
            for k in range(n):
                if at[k] < at[k + 1]:
                    out[order[at[k] : at[k + 1]]] = _unpacked(log.pop(k).as_py(), int(at[k + 1] - at[k]), 4) * _STEP
            return out

        data, starts = blob(t["text"])
        h, k = word_hashes(data, starts)
        words, index = np.unique(h, return_inverse=True)
        keys = known["word"].to_numpy().view(np.uint64)
        order = np.argsort(keys)
        c = known["c"].to_numpy()[order][np.searchsorted(keys[order], words)] if len(words) else np.zeros(0, np.int64)
        row = np.repeat(np.arange(len(k)), k)
        p = np.log10((c + 0.1) / low)
        base_score = np.bincount(row, p[index], len(k)) + np.log10((ends + 0.1) / low)
        return pa.table({
            "doc_id": t["doc_id"], "held_out": t["held_out"], "n_tokens": k + 1, "n_known": np.bincount(row, c[index] > 0, len(k)).astype(np.int64) + (ends > 0),
            "train_tokens": np.full(len(k), total), "base_score": base_score, "score": model.value.score(data, starts, answer),
        })

    told = told.unionByName(replies, allowMissingColumns=True)
    return base.groupBy("shard").cogroup(told.groupBy("shard")).applyInArrow(lambda t, c: score(t, c), SCHEMA)


def adaptive(docs: DataFrame, order: int = 4) -> DataFrame:
    """(doc_id, score): log10 of each text's probability under a trie that starts empty."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            s = [Trie(order).code_length(t.encode()) for t in b["text"].to_pylist()]
            yield pa.RecordBatch.from_arrays([b["doc_id"], pa.array(s, pa.float64())], ["doc_id", "score"])

    return doc_text(docs).mapInArrow(run, "doc_id long, score double")


def op9_ppm(spark: SparkSession, sf_dir: str) -> DataFrame:
    return score_documents(table(spark, sf_dir, "documents"))


def ppm_base(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The part of op9 that SQL can express."""
    return op9_ppm(spark, sf_dir).select("doc_id", "held_out", "n_tokens", "n_known", "train_tokens", F.round("base_score", 3).alias("base_score"))


_BASE_SQL = """
WITH RECURSIVE steps(i, c, k) AS (
    SELECT i, i, 0 FROM range(256) r(i) UNION ALL SELECT i, xor(c >> 1, 3988292384 * (c & 1)), k + 1 FROM steps WHERE k < 8
), sums AS (SELECT list(c ORDER BY i) AS s FROM steps WHERE k = 8), ids AS (
    SELECT doc_id, coalesce(text, '') AS text, list_prepend(4294967295::BIGINT, [CAST(ascii(x) AS BIGINT) FOR x IN string_split(coalesce(CAST(doc_id AS VARCHAR), ''), '') IF x <> '']) AS b FROM documents
), docs AS (
    SELECT doc_id, xor(list_reduce(b, lambda a, x: xor(a >> 8, s[CAST(xor(a, x) & 255 AS INTEGER) + 1])), 4294967295) % 10 = 0 AS held_out,
        list_append(regexp_extract_all(translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\\x20\\x09-\\x0D]+'), '') AS w FROM ids, sums
), tokens AS (SELECT doc_id, held_out, unnest(w) AS w FROM docs),
counts AS (SELECT w, count(*) AS c FROM tokens WHERE NOT held_out GROUP BY w),
whole AS (SELECT CAST(coalesce(sum(c), 0) AS BIGINT) AS n, count(*) AS v FROM counts)
SELECT doc_id, held_out, count(*) AS n_tokens, count(c) AS n_known, n AS train_tokens, round(sum(log10((coalesce(c, 0) + 0.1::DOUBLE) / (n + 0.1::DOUBLE * (v + 1)))), 3) AS base_score
FROM tokens LEFT JOIN counts USING (w), whole GROUP BY doc_id, held_out, n"""


QUERIES = {"op9_ppm": op9_ppm, "ppm_base_score": ppm_base}
ORACLE = {"ppm_base_score": _BASE_SQL}
