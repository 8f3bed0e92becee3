"""Personal data by weak supervision, in DataFrame expressions only.

Candidate spans come from patterns: e-mail, network address, payment card, phone, and secret (a quoted value
assigned to a token, key or password).  Three labelers vote on each candidate, 1 for, 0 against, -1 abstaining:

* pattern: the strict form and its checks (parts of an address, Luhn's sum, number of digits);
* gazetteer: well-known endings, issuer digits, calling codes, key words;
* context: what stands right before and after.

Expectation-maximisation over the counts of vote patterns (at most 27 a kind) estimates how reliable each
labeler is; its posteriors train a logistic span classifier over buckets of votes, length and neighbours.
Spans that satisfy the contract's base rules always stay; the classifier adds candidates that fail them.
What the driver sees are counts of buckets, whose number does not grow with the corpus.

Cases: null or empty text has no spans; rows are judged one by one, so repeated ids and null ids stay as they
are; patterns are possessive and start only where a run of their characters starts, so very long
texts take linear time and constant stack; no documents give no rows.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from bandspark.llm.common import doc_text, saved, table

BUCKET = ("kind", "pattern", "gazetteer", "context", "size")
KINDS = ("email", "ip", "card", "phone", "secret")
_MAIL = "[A-Za-z0-9._%+-]"
PATTERNS = {
    "email": rf"(?:\G|(?<!{_MAIL})){_MAIL}++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "ip": r"(?:\G|(?<![0-9]))[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++",
    "card": r"[0-9](?:[\x20-]?+[0-9])++",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
    "secret": r"""\b(?:token|secret|password|passwd|api_?key)\b[\x20]{0,4}[=][\x20]{0,4}(?:"[^"\n]{8,}+"|[0-9A-Za-z_+/.-]{8,}+)""",
}
NEEDS = {"email": "@", "ip": ".", "card": None, "phone": "+", "secret": "="}
# fixed values: endings, issuer digits and calling codes that the gazetteer knows
ENDINGS = ("com", "org", "net", "edu", "gov", "info", "io", "de", "fr", "es", "uk", "eu", "co")
ISSUERS = "^(4|5[1-5]|2[2-7]|3[47]|3[068]|6011|65|35|62)"
CALLING = r"^\+(1|7|20|27|3[0-469]|4[013-9]|5[1-8]|6[0-6]|8[1246]|9[0-58])"


BLOCK = 256


def _found(docs: DataFrame, text: Column) -> DataFrame:
    """docs with a column _<kind>: array<struct<start, hit, before, after>>; the gaps between hits give the places.

    Each step is a projection of its own, so that what later steps use again and again is computed once a row.  Catalyst merges a step whose
    columns the next one names once, even within a function that runs per element; naming them twice (a test for null) keeps it apart.
    """
    each = lambda make: {f"_{name}_{kind}": column for kind in KINDS for name, column in make(kind).items()}
    col = lambda name, kind: F.col(f"_{name}_{kind}")
    none = F.lit([]).cast("array<string>")

    def hits(kind: str) -> dict:
        there = text.rlike("[0-9]{2}|[0-9][ -][0-9]") if NEEDS[kind] is None else F.contains(text, F.lit(NEEDS[kind]))
        return {"hits": F.when(there, F.regexp_extract_all(text, F.lit(PATTERNS[kind]), F.lit(0))).otherwise(none)}

    def sums(kind: str) -> dict:
        lengths = col("lengths", kind)
        last = F.floor((F.size(lengths) - 1) / BLOCK).cast("int")
        return {"blocks": F.transform(F.sequence(F.lit(0), last), lambda b: F.aggregate(F.slice(lengths, b * BLOCK + 1, F.lit(BLOCK)), F.lit(0), lambda x, y: x + y))}

    def sums_before(kind: str) -> dict:
        blocks = col("blocks", kind)
        return {"before": F.when(blocks.isNotNull(), F.transform(F.sequence(F.lit(0), F.size(blocks) - 1), lambda b: F.aggregate(F.slice(blocks, F.lit(1), b), F.lit(0), lambda x, y: x + y)))}

    def places(kind: str) -> dict:
        lengths, before = col("lengths", kind), col("before", kind)

        def one(k: Column) -> Column:
            block = F.floor(k / BLOCK).cast("int")
            return F.get(before, block) + F.aggregate(F.slice(lengths, block * BLOCK + 1, k - block * BLOCK), F.lit(0), lambda x, y: x + y)

        return {"at": F.when(before.isNotNull() & lengths.isNotNull(), F.transform(F.sequence(F.lit(0), F.size(lengths) - 1), one))}

    def placed(kind: str) -> dict:
        zipped = F.arrays_zip(col("hits", kind).alias("hit"), col("gaps", kind).alias("gap"), F.slice(col("gaps", kind), F.lit(2), F.size(col("hits", kind))).alias("next"), col("at", kind).alias("at"))
        make = lambda z: F.struct((z["at"] + F.length(z["gap"])).alias("start"), z["hit"].alias("hit"), F.right(z["gap"], F.lit(1)).alias("before"), F.left(z["next"], F.lit(1)).alias("after"))
        return {"placed": F.filter(F.transform(zipped, make), lambda z: z["hit"].isNotNull())}

    def lengths(kind: str) -> dict:
        zipped = F.arrays_zip(col("gaps", kind).alias("g"), col("hits", kind).alias("h"))
        return {"lengths": F.transform(zipped, lambda z: F.length(z["g"]) + F.coalesce(F.length(z["h"]), F.lit(0)))}

    gaps = lambda kind: {"gaps": F.when(F.size(col("hits", kind)) > 0, F.split(text, PATTERNS[kind], -1)).otherwise(F.array(F.lit("")))}
    for make in (hits, gaps, lengths, sums, sums_before, places, placed):
        docs = docs.withColumns(each(make))
    return docs


def _luhn(digits: Column) -> Column:
    def part(i: Column) -> Column:
        d = F.substring(digits, F.length(digits) - i + 1, F.lit(1)).cast("int")
        return F.when(i % 2 == 1, d).otherwise(F.when(d > 4, d * 2 - 9).otherwise(d * 2))

    return F.aggregate(F.sequence(F.lit(1), F.length(digits)), F.lit(0), lambda s, i: s + part(i)) % 10 == 0


def _passes(kind: str, hit: Column) -> Column:
    digits = F.regexp_replace(hit, "[^0-9]", "")
    if kind == "ip":
        return F.forall(F.split(hit, r"\."), lambda p: F.regexp_replace(p, "^0+", "").rlike("^([0-9]{0,2}|1[0-9]{2}|2[0-4][0-9]|25[0-5])$"))
    if kind == "card":
        return F.when(F.length(digits).between(14, 19), _luhn(digits)).otherwise(F.lit(False))
    if kind == "phone":
        return F.length(digits).between(10, 15)
    return F.lit(True)


def _gazetteer(kind: str, hit: Column) -> Column:
    digits = F.regexp_replace(hit, "[^0-9]", "")
    if kind == "email":
        return F.when(F.lower(F.element_at(F.split(hit, r"\."), -1)).isin(*ENDINGS), 1).otherwise(-1)
    if kind == "ip":
        return F.when(hit.rlike(r"^(0|127|255)\."), 0).otherwise(-1)
    if kind == "card":
        return F.when(~F.length(digits).between(14, 19), 0).when(digits.rlike(ISSUERS), 1).otherwise(-1)
    if kind == "phone":
        return F.when(hit.rlike(CALLING), 1).otherwise(0)
    return F.when(hit.rlike('[0-9A-Fa-f]{16,}"?$'), 1).otherwise(-1)


def _long_enough(kind: str):
    """Short runs of digits are numbers, not candidates for a card."""
    return lambda z: F.length(F.regexp_replace(z["hit"], "[^0-9]", "")) >= 10 if kind == "card" else F.lit(True)


def _judged(kind: str, number: int):
    def judged(z: Column) -> Column:
        hit, ok = z["hit"], _passes(kind, z["hit"])
        glued = z["before"].rlike(r"[\p{L}0-9_.]") | z["after"].rlike(r"[\p{L}0-9_]")
        return F.struct(
            z["start"].alias("start"), F.lit(number).alias("kind"), (z["start"] + F.length(hit)).alias("end"), (ok if kind != "secret" else F.lit(False)).alias("base"),
            ok.cast("int").alias("pattern"), _gazetteer(kind, hit).alias("gazetteer"), F.when(glued, 0).otherwise(1).alias("context"), F.least(F.floor(F.length(hit) / 8).cast("int"), F.lit(5)).alias("size"),
        )

    return judged


def candidates(docs: DataFrame, keep: tuple[str, ...] = ()) -> DataFrame:
    """(doc_id or keep..., spans array<struct<start, kind, end, base, pattern, gazetteer, context, size>>) per row."""
    found = _found(docs.select(*(keep or ("doc_id", "text"))), F.coalesce("text", F.lit("")))
    each = [F.transform(F.filter(f"_placed_{kind}", _long_enough(kind)), _judged(kind, number)) for number, kind in enumerate(KINDS)]
    return found.select(*(keep or ("doc_id",)), F.array_sort(F.concat(*each)).alias("spans"))


def reliabilities(counts: dict[tuple[int, int, int, int], int], rounds: int = 60) -> tuple[dict, dict]:
    """Per kind the prior and each labeler's rates, and the posterior of each (kind, votes), by EM with smoothing."""
    post, model = {}, {}
    for kind in {k[0] for k in counts}:
        rows = [(k[1:], n) for k, n in counts.items() if k[0] == kind]
        prior, hit, miss = 0.7, [0.8] * 3, [0.3] * 3
        for _ in range(rounds):
            p = {}
            for votes, _n in rows:
                a, b = math.log(prior), math.log(1 - prior)
                for j, v in enumerate(votes):
                    if v >= 0:
                        a += math.log(hit[j] if v else 1 - hit[j])
                        b += math.log(miss[j] if v else 1 - miss[j])
                p[votes] = 1 / (1 + math.exp(max(-700.0, min(700.0, b - a))))
            good = sum(n * p[v] for v, n in rows)
            bad = sum(n * (1 - p[v]) for v, n in rows)
            prior = (good + 1.4) / (good + bad + 2)
            for j in range(3):
                up = [(n * p[v], n * (1 - p[v]), v[j]) for v, n in rows if v[j] >= 0]
                hit[j] = (sum(x for x, _, v in up if v) + 8) / (sum(x for x, _, _ in up) + 10)
                miss[j] = (sum(y for _, y, v in up if v) + 3) / (sum(y for _, y, _ in up) + 10)
        post |= {(kind, *v): x for v, x in p.items()}
        model[KINDS[kind]] = {"prior": prior, "hit": hit, "miss": miss}
    return post, model


def _features(kind: int, pattern: int, gazetteer: int, context: int, size: int) -> tuple[str, ...]:
    return ("bias", f"k{kind}", f"p{pattern}", f"g{gazetteer}", f"c{context}", f"s{size}", f"k{kind}p{pattern}", f"k{kind}g{gazetteer}", f"k{kind}c{context}")


def train(rows: list[tuple[tuple[int, ...], int, float]], rounds: int = 80, rate: float = 0.5) -> dict[str, float]:
    """Weights of the span classifier from (features, count, posterior): logistic loss, scaled gradient steps."""
    w: dict[str, float] = {}
    square: dict[str, float] = {}
    total = sum(n for _, n, _ in rows) or 1
    named = [(_features(*f), n / total, p) for f, n, p in rows]
    for _ in range(rounds):
        g: dict[str, float] = {}
        for names, share, p in named:
            s = sum(w.get(x, 0.0) for x in names)
            e = share * (1 / (1 + math.exp(-max(-50.0, min(50.0, s)))) - p)
            for x in names:
                g[x] = g.get(x, 0.0) + e
        for x, v in g.items():
            v += 1e-4 * w.get(x, 0.0)
            square[x] = square.get(x, 0.0) + v * v
            w[x] = w.get(x, 0.0) - rate * v / (math.sqrt(square[x]) + 1e-9)
    return w


def _bucket_names(found: DataFrame, threshold: float) -> list[str]:
    """Buckets of candidates that the span classifier takes; found has spans."""
    counts = found.select(F.explode("spans").alias("s")).groupBy(*(F.col(f"s.{x}").alias(x) for x in BUCKET)).count().collect()  # at most 5 * 3**3 * 6 rows
    votes: dict = {}
    for r in counts:
        votes[tuple(r[:4])] = votes.get(tuple(r[:4]), 0) + r["count"]
    post, _ = reliabilities(votes)
    w = train([(tuple(r[:5]), r["count"], post[tuple(r[:4])]) for r in counts])
    score = {tuple(r[:5]): 1 / (1 + math.exp(-sum(w[x] for x in _features(*r[:5])))) for r in counts}
    return sorted("_".join(map(str, k)) for k, p in score.items() if p >= threshold)


def find_pii(docs: DataFrame, threshold: float = 0.5, keep: tuple[str, ...] = ()) -> DataFrame:
    """(doc_id, keep..., spans array<struct<start, kind, end, base, ...>>): base spans, and those the classifier adds."""
    found = saved(candidates(docs if keep else doc_text(docs), keep), "pii")
    good = _bucket_names(found, threshold)
    name = lambda s: F.concat_ws("_", *(s[x].cast("string") for x in BUCKET))
    chosen = F.filter("spans", lambda s: s["base"] | F.array_contains(F.lit(good or [""]), name(s)))
    return found.withColumn("spans", chosen)


PIECE = 4096


def redacted(docs: DataFrame, threshold: float = 0.5) -> DataFrame:
    """docs with each span replaced by its kind in brackets; spans that overlap an earlier one are covered by it.

    All columns stay as they were but text and, if there is one, n_chars.  Texts are cut into pieces once and what is
    between spans is taken from those, so that time does not grow with the square of a text's length or spans.
    """
    row = docs.select(F.struct(*docs.columns).alias("_row"), F.col("text").cast("string").alias("text"))
    found = find_pii(row, threshold, ("_row", "text"))
    some = F.size("spans") > 0
    kinds = F.lit([f"[{k.upper()}]" for k in KINDS])
    every = lambda n: F.sequence(F.lit(0), n - 1)
    blocks = F.ceil(F.size("spans") / BLOCK).cast("int")
    there = lambda name: F.col(name).isNotNull()

    def between(a: Column, b: Column) -> Column:
        first, last = F.floor(a / PIECE).cast("int"), F.floor((b - 1) / PIECE).cast("int")
        joined = F.array_join(F.slice("_pieces", first + 1, last - first + 1), "")
        return F.when(b > a, F.substring(joined, a - first * PIECE + 1, b - a)).otherwise("")

    def reached(k: Column) -> Column:
        block = F.floor(k / BLOCK).cast("int")
        return F.greatest(F.get("_before", block), F.coalesce(F.array_max(F.slice("_ends", block * BLOCK + 1, k - block * BLOCK)), F.lit(0)))

    def part(z: Column) -> Column:
        return F.when(z["x"]["start"] >= z["at"], F.concat(between(z["at"], z["x"]["start"]), F.get(kinds, z["x"]["kind"]))).otherwise("")

    # null without spans.  Before each span: the largest end of those before it, from blocks' largest ends
    steps = (
        {"_pieces": F.when(some, F.regexp_extract_all("text", F.lit(f"(?s).{{1,{PIECE}}}"), F.lit(0))), "_ends": F.when(some, F.transform("spans", lambda x: x["end"]))},
        {"_most": F.when(there("_ends"), F.transform(every(blocks), lambda k: F.array_max(F.slice("_ends", k * BLOCK + 1, F.lit(BLOCK)))))},
        {"_before": F.when(there("_most"), F.transform(every(blocks), lambda k: F.coalesce(F.array_max(F.slice("_most", F.lit(1), k)), F.lit(0))))},
        {"_at": F.when(there("_before") & there("_ends"), F.transform(every(F.size("spans")), reached))},
        {"_parts": F.when(there("_at") & there("_pieces"), F.transform(F.arrays_zip(F.col("spans").alias("x"), F.col("_at").alias("at")), part))},
        {"_new": F.when(there("_parts"), F.concat(F.array_join("_parts", ""), between(F.array_max("_ends"), F.length("text")))).otherwise(F.col("text"))},
    )
    for step in steps:
        found = found.withColumns(step)
    changed = {"text": F.col("_new")}
    if "n_chars" in docs.columns:
        changed["n_chars"] = F.when(some, F.length("_new").cast(docs.schema["n_chars"].dataType)).otherwise(F.col("_row.n_chars"))
    return found.select(*(changed.get(c, F.col("_row")[c]).alias(c) for c in docs.columns))


def digests(found: DataFrame) -> DataFrame:
    kinds = F.lit(list(KINDS))
    text = lambda spans: F.array_join(F.transform(spans, lambda s: F.concat_ws(":", F.get(kinds, s["kind"]), s["start"].cast("string"), s["end"].cast("string"))), ",")
    base = F.filter("spans", lambda s: s["base"])
    counts = [F.size(F.filter("spans", lambda s: s["base"] & (s["kind"] == F.lit(k)))).cast("long").alias(f"n_{KINDS[k]}") for k in range(4)]
    return found.select("doc_id", *counts, F.sha2(text(base), 256).alias("base_sha256"), text(F.col("spans")).alias("spans"))


def op2_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    return digests(find_pii(table(spark, sf_dir, "documents")))


def pii_base(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The part of op2 that patterns alone decide, which SQL can express."""
    return op2_pii(spark, sf_dir).drop("spans")


def _base_sql() -> str:
    # fixed values: the base patterns
    rules = {"email": "[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(?:\\.[A-Za-z0-9-]+)+", "ip": "[0-9]+\\.[0-9]+\\.[0-9]+\\.[0-9]+", "card": "[0-9](?:[\\x20-]?[0-9])+", "phone": "\\+[0-9][\\x20().0-9-]+[0-9]"}
    digits = "regexp_replace(hit, '[^0-9]', '', 'g')"
    luhn = f"list_sum([CASE WHEN i % 2 = 1 THEN d WHEN d > 4 THEN 2 * d - 9 ELSE 2 * d END for d, i in [CAST(x AS INTEGER) for x in string_split(reverse({digits}), '')]]) % 10 = 0"
    good = {
        "email": "true", "ip": "len([p for p in string_split(hit, '.') if length(ltrim(p, '0')) > 3 OR CAST('0' || left(ltrim(p, '0'), 3) AS INTEGER) > 255]) = 0",
        "card": f"CASE WHEN length({digits}) BETWEEN 14 AND 19 THEN {luhn} ELSE false END", "phone": f"length({digits}) BETWEEN 10 AND 15",
    }
    each = " UNION ALL ".join(
        f"SELECT doc_id, '{kind}' AS kind, {n} AS number, hit, spot, {good[kind]} AS ok FROM (SELECT doc_id, unnest(hits) AS hit, unnest([CAST(list_sum([length(g) for g in gaps[1:k]]) + coalesce(list_sum([length(h) for h in hits[1:k - 1]]), 0) AS BIGINT) for k in range(1, len(hits) + 1)]) AS spot "
        f"FROM (SELECT doc_id, regexp_extract_all(t, '{rule}') AS hits, string_split_regex(t, '{rule}') AS gaps FROM docs) WHERE len(hits) > 0)"
        for n, (kind, rule) in enumerate(rules.items())
    )
    counts = ", ".join(f"count(*) FILTER (kind = '{kind}') AS n_{kind}" for kind in rules)
    named = "string_agg(kind || ':' || spot || ':' || (spot + length(hit)), ',' ORDER BY spot, number)"
    return f"WITH docs AS (SELECT doc_id, coalesce(text, '') AS t FROM documents), found AS ({each}) SELECT doc_id, {counts}, sha256(coalesce({named}, '')) AS base_sha256 FROM docs LEFT JOIN (SELECT * FROM found WHERE ok) USING (doc_id) GROUP BY doc_id"


QUERIES = {"op2_pii": op2_pii, "pii_base_spans": pii_base}
ORACLE = {"pii_base_spans": _base_sql()}
