"""Best-fit packing of token sequences by hierarchical residual packing.

Every partition tokenises its documents, cuts only those longer than a sequence, and packs its pieces best fit, longest
first.  Full and nearly full bins are final there.  Underfull bins move up a tree of tasks as items as long as
their fill, where best fit packs them again; each round joins ``fan`` tasks of the one before.  Bins of a task that would hold
more than ``most_open`` of them are dealt by hash over as many parts as it takes, each packed for itself, so that memory stays
bounded and all underfull bins go on to the next round.

Cases: a null or empty text is one piece that holds only the end id; rows with null or repeated ids are packed as
documents of their own; no documents give no rows.
"""

from __future__ import annotations

import json
import os
import re
import zlib
from collections.abc import Iterator
from functools import lru_cache
from itertools import groupby

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from bandspark.llm.common import doc_text, saved, table

CAPACITY = 2048
END = 0
# What the fast way reads: visible ASCII, white space, Western letters of one code point and dashes and quotes; none of it changes by composition.
_PLAIN = re.compile("[\\t-\\r -~\u00c0-\u00d6\u00d8-\u00f6\u00f8-\u00ff\u2010-\u2027]*")
_SPLIT = re.compile("'s|'t|'re|'ve|'m|'ll|'d|[a-z\u00df-\u00f6\u00f8-\u00ff]+|[0-9]|[^\\sa-z0-9\u00df-\u00f6\u00f8-\u00ff]+")  # fixed values: the vocabulary's own rule
_RULE = json.dumps(r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+")
_SPACE = re.compile("[ \n]")


class Encoder:
    """Ids of whole texts as little-endian numbers, as the tokenizer file gives them.

    No token crosses a space or a line end.  Words of plain signs are split by the vocabulary's rule, each part ends in one
    space that stands for the end of a word, and parts are merged by rank, which is the same as by the list of
    merges where each merge makes the next id.  Any other word, or one that may hold a special token, goes
    through the tokenizer, as does everything if the file has merges of another kind.  Nothing is kept between texts.
    """

    def __init__(self, path: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        with open(path, encoding="utf-8") as f:
            self.merger = self._by_rank(json.load(f))

    @staticmethod
    def _by_rank(spec: dict):
        import tiktoken

        model = spec["model"]
        vocab, mark = model.get("vocab"), model.get("end_of_word_suffix")
        merges = ["".join(m) if isinstance(m, list) else m.replace(" ", "") for m in model.get("merges", [])]
        if model["type"] != "BPE" or mark != "</w>" or _RULE not in json.dumps(spec["pre_tokenizer"]) or any(vocab.get(m) != 512 + k for k, m in enumerate(merges)):
            return None
        shown = [*range(33, 127), *range(161, 173), *range(174, 256)]  # bytes that the file writes as themselves
        byte = {chr(b): b for b in shown} | {chr(256 + k): b for k, b in enumerate(sorted(set(range(256)) - set(shown)))}
        special = {t["content"] for t in spec["added_tokens"]}
        ranks = {bytes(byte[c] for c in t.removesuffix(mark)) + b" " * t.endswith(mark): k for t, k in vocab.items() if t not in special}
        return tiktoken.Encoding("words", pat_str="[^ ]+ ", mergeable_ranks=ranks, special_tokens={})

    def encode(self, text: str) -> np.ndarray:
        if self.merger is None:
            return self._others(text)
        if _PLAIN.fullmatch(text) and "<|" not in text:
            return self._plain(text)
        each = groupby(_SPACE.split(text), lambda w: "<|" not in w and _PLAIN.fullmatch(w) is not None)
        return np.concatenate([(self._plain if plain else self._others)(" ".join(ws)) for plain, ws in each])

    def _plain(self, text: str) -> np.ndarray:
        parts = _SPLIT.findall(text.lower())
        return self.merger.encode_to_numpy(" ".join(parts) + " ", disallowed_special=()) if parts else np.zeros(0, "<u4")

    def _others(self, text: str) -> np.ndarray:
        return np.array(self.tokenizer.encode(text, add_special_tokens=False).ids, "<u4")


@lru_cache(maxsize=1)
def encoder(path: str) -> Encoder:
    """One for all tasks of a worker."""
    return Encoder(path)


def best_fit(lengths: np.ndarray, capacity: int) -> tuple[np.ndarray, np.ndarray]:
    """(bin, offset) of each item, longest first into the fullest bin it fits.

    Bins are kept by what is left of them, and a bit set says which amounts there are; a step costs the same
    however many bins are open.
    """
    bins, offsets = np.zeros(len(lengths), np.int64), np.zeros(len(lengths), np.int64)
    left: list[list[int]] = [[] for _ in range(capacity + 1)]
    there, made = 0, 0
    for k in np.argsort(-lengths, kind="stable").tolist():
        n = int(lengths[k])
        fits = there >> n
        if fits:
            room = n + (fits & -fits).bit_length() - 1
            b = left[room].pop()
            if not left[room]:
                there &= ~(1 << room)
        else:
            b, room = made, capacity
            made += 1
        bins[k], offsets[k] = b, capacity - room
        if room > n:
            left[room - n].append(b)
            there |= 1 << (room - n)
    return bins, offsets


PLACED = "doc_id long, piece int, start long, length long, ids_crc32 long, bin long, at long"
MOVED = "bin long, parent long, base long, fill long, final boolean, task long"


def pack(docs: DataFrame, tokenizer_path: str, capacity: int = CAPACITY, slack: int = 8, fan: int = 16, most_open: int = 100_000) -> DataFrame:
    """(doc_id, piece, start, length, ids_crc32, sequence_id, offset) per piece."""

    def local(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode = encoder(tokenizer_path).encode
        end = np.array([END], "<u4").tobytes()
        ids, pieces, starts, lengths, sums = [], [], [], [], []
        for b in batches:
            for doc, text in zip(b["doc_id"].to_pylist(), b["text"].to_pylist(), strict=True):
                raw = encode(text).tobytes() + end
                for k in range(0, len(raw), 4 * capacity):
                    part = raw[k : k + 4 * capacity]
                    ids.append(doc)
                    pieces.append(k // (4 * capacity))
                    starts.append(k // 4)
                    lengths.append(len(part) // 4)
                    sums.append(zlib.crc32(part))
        if not ids:
            return
        bins, at = best_fit(np.array(lengths), capacity)
        bins += TaskContext.get().partitionId() << 32
        out = pa.table([pa.array(ids, pa.int64()), pa.array(pieces, pa.int32()), *(pa.array(x, pa.int64()) for x in (starts, lengths, sums, bins, at))], names=[x.split()[0] for x in PLACED.split(", ")])
        yield from out.to_batches(max_chunksize=10_000)

    placed = saved(doc_text(docs).mapInArrow(local, PLACED), "placed")
    bins = placed.groupBy("bin").agg(F.sum("length").alias("fill"))
    bins = bins.where(F.col("fill") < capacity - slack).withColumn("task", F.shiftright("bin", 32))

    def again(level: int):
        def one(items: pd.DataFrame) -> pd.DataFrame:
            items = items.sort_values(["fill", "bin"], ascending=[False, True], ignore_index=True)
            at, base = best_fit(items["fill"].to_numpy(), capacity)
            task = int(items["task"].iloc[0])
            fill = np.bincount(at, items["fill"].to_numpy()).astype(np.int64)
            final = fill >= capacity - slack
            first = int(items["first"].iloc[0])  # bins that lower parts of the task can make
            return pd.DataFrame({"bin": items["bin"], "parent": (level << 56) + (task << 32) + first + at, "base": base, "fill": fill[at], "final": final[at], "task": task})

        return one

    # moved: for each bin that was not final, the bin that now holds it and where
    top = bins.agg(F.max("task")).first()[0]
    where, level = None, 0
    while top is not None and (top > 0 or level == 0):
        level += 1
        open_ = bins.select("bin", "fill", F.floor(F.col("task") / fan).cast("long").alias("task"))
        many = open_.groupBy("task").agg(F.ceil(F.count("*") / most_open).alias("parts"))
        dealt = open_.join(many, "task").withColumn("part", F.pmod(F.xxhash64("bin"), "parts"))
        sizes = dealt.groupBy("task", "part").agg(F.count("*").alias("m"))
        first = F.coalesce(F.sum("m").over(W.partitionBy("task").orderBy("part").rowsBetween(W.unboundedPreceding, -1)), F.lit(0))
        numbered = saved(sizes.select("task", "part", first.alias("first")), "parts")  # a row for each part
        moved = saved(dealt.join(numbered, ["task", "part"]).groupBy("task", "part").applyInPandas(again(level), MOVED), "moved")
        bins = moved.where("NOT final").groupBy(F.col("parent").alias("bin")).agg(F.first("fill").alias("fill"), F.first("task").alias("task"))
        step = moved.select("bin", "parent", "base")
        if where is None:
            where = step
        else:
            up = step.selectExpr("bin AS parent", "parent AS higher", "base AS more")
            where = saved(where.join(up, "parent", "left").selectExpr("bin", "coalesce(higher, parent) AS parent", "base + coalesce(more, 0) AS base"), "where")
        top //= fan
    if where is None:
        where = placed.select(F.col("bin"), F.col("bin").alias("parent"), F.col("at").alias("base")).limit(0)
    out = placed.join(where, "bin", "left")
    return out.select("doc_id", "piece", "start", "length", "ids_crc32", F.coalesce("parent", "bin").alias("sequence_id"), (F.col("at") + F.coalesce("base", F.lit(0))).alias("offset"))


def op4_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from bandspark import _tokenizer_assets

    return pack(table(spark, sf_dir, "documents"), str(_tokenizer_assets.path("word_bpe_49k.json")))


QUERIES = {"op4_packing": op4_packing}
ORACLE: dict[str, str] = {}
