"""Every operator against a plain version, and on the odd cases its docstring defines."""

import hashlib
import math
import random
import re
import time
import zlib
from collections import Counter

import numpy as np
import pandas as pd
import pytest

from bandspark.llm import ann, chat, decontamination, ngram_join, packing, pii, ppm, quality, suffix_dedup, toxicity
from bandspark.llm.common import components

DOCS = "doc_id long, text string, lang string, source string, n_chars long, spans string, key int"
LOW = re.compile("[A-Z]+")


def frame(spark, rows):
    return spark.createDataFrame([(i, t, None, "s", None, "x", 1) for i, t in rows], DOCS)


def odd_rows():
    long = " ".join(f"w{k % 977}" for k in range(20_000))
    return [(1, None), (2, ""), (3, " \n\t"), (4, "one"), (5, "one two"), (6, "one two three four five six"), (7, "one two three four five six"), (8, long), (9, long), (None, "null id " * 30), (11, "é" * 400), (12, "a" * 5000), (12, "a" * 5000), (13, "x y " * 300)]


def documents(spark, small):
    return spark.read.parquet(f"{small}/documents.parquet")


def pairs(df):
    return [(r.doc_id, r.text) for r in df.select("doc_id", "text").collect()]


def lower(t):
    return LOW.sub(lambda m: m.group().lower(), t or "")


def words(t):
    return re.findall(r"[^\x20\x09-\x0D]+", lower(t))


# substring deduplication


def plain_dedup(rows, n, order=lambda r: (r[0] is not None, r[0] or 0, r[1] or "")):
    seen, out = set(), []
    for i, t in sorted(rows, key=order):
        b = (t or "").encode()
        gone = bytearray(len(b))
        for p in range(len(b) - n + 1):
            s = b[p : p + n]
            if s in seen:
                gone[p : p + n] = b"\1" * n
            seen.add(s)
        kept = bytes(x for x, g in zip(b, gone, strict=True) if not g)
        out.append((i, len(b), sum(gone), len([x for x in bytes(gone).split(b"\0") if x]), hashlib.sha256(kept).hexdigest()))
    return Counter(out)


@pytest.mark.parametrize("options", [{}, {"shard_bytes": 3000, "hot": 2}])
def test_suffix_dedup(spark, small, options):
    for df in (documents(spark, small), frame(spark, odd_rows())):
        got = suffix_dedup.suffix_dedup(df, **options).drop("removed").collect()
        assert Counter(map(tuple, got)) == plain_dedup(pairs(df), 100)


def test_empty_tables_of_spans(spark):
    none = frame(spark, [(1, "x")]).limit(0)
    assert suffix_dedup.suffix_dedup(none).count() == 0 == pii.find_pii(none).count() == pii.redacted(none).count()
    assert suffix_dedup.suffix_dedup(none).columns == ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", "removed"]


def test_suffix_dedup_of_rows_that_share_an_id(spark):
    rng = random.Random(4)
    parts = ["".join(rng.choice("abcdef ") for _ in range(150)) for _ in range(6)]
    rows = [(None if k % 3 else 7, "".join(rng.sample(parts, 3))) for k in range(40)]
    df = frame(spark, rows)
    n = -(-sum(len(t) for _, t in rows) // 2000)
    shard = {(r.doc_id, r.text): r.shard for r in df.selectExpr("doc_id", "text", f"pmod(xxhash64(doc_id, text), {n}) AS shard").collect()}
    want = plain_dedup(rows, 100, lambda r: (r[0] is not None, r[0] or 0, shard[r], r[1]))
    for layout in (df, df.repartition(5)):
        assert Counter(map(tuple, suffix_dedup.suffix_dedup(layout, shard_bytes=2000).drop("removed").collect())) == want


def test_suffix_array_orders_and_prefixes():
    rng = np.random.default_rng(1)
    text = rng.integers(97, 99, 3000).astype(np.uint8)
    text[1000:1400] = text[:400]
    order, rank = suffix_dedup.suffix_array(text, 100)
    raw = text.tobytes()
    keys = [raw[k : k + 100] for k in order.tolist()]
    assert keys == sorted(keys)
    shared = suffix_dedup.common_prefixes(text, order, rank, 100)
    for k in range(1, len(order)):
        a, b = keys[k - 1], keys[k]
        want = next((j for j, (x, y) in enumerate(zip(a, b, strict=False)) if x != y), min(len(a), len(b)))
        assert shared[k] == want


# personal data

RULES = (("email", r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+"), ("ip", r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)"), ("card", r"[0-9]([\x20-]?[0-9])+"), ("phone", r"\+[0-9][\x20().0-9-]+[0-9]"))


def luhn(d):
    return sum(int(c) if k % 2 == 0 else int(c) * 2 - 9 * (int(c) > 4) for k, c in enumerate(reversed(d))) % 10 == 0


def base_spans(text):
    out = []
    for k, (kind, rx) in enumerate(RULES):
        for m in re.finditer(rx, text or ""):
            d = re.sub("[^0-9]", "", m.group())
            ok = {"email": True, "ip": all(int(x) <= 255 for x in m.group().split(".")) if kind == "ip" else True, "card": 14 <= len(d) <= 19 and luhn(d), "phone": 10 <= len(d) <= 15}[kind]
            if ok:
                out.append((m.start(), k, f"{kind}:{m.start()}:{m.end()}"))
    return ",".join(x for *_, x in sorted(out))


def test_pii_base_spans(spark, small):
    rows = [(1, None), (2, ""), (3, "a@b.c_d@e.f g@h 1.2.3.4.5.6.7.8 001.002.0003.255 256.1.1.1"), (4, "+1 (23) 45-6789 0 x 4111 1111-1111 1111"), (5, "9" * 9000), (6, "a@" + "b.c" * 9000), (7, "é😀 4111111111111111 ok"), (7, "a@b.co " * 700), (None, 'token = "69760a67bd64a3a7e9ecd68ae8373485c8942606" x@y.com')]
    for df in (frame(spark, rows), documents(spark, small)):
        got = pii.digests(pii.find_pii(df)).select("doc_id", "base_sha256").collect()
        assert Counter(map(tuple, got)) == Counter((i, hashlib.sha256(base_spans(t).encode()).hexdigest()) for i, t in pairs(df))


def test_pii_redaction_keeps_columns(spark):
    df = frame(spark, [(1, "mail a@b.com or a@b.com."), (2, None), (3, "clean")])
    got = {r.doc_id: r for r in pii.redacted(df).collect()}
    assert got[1].text == "mail [EMAIL] or [EMAIL]." and got[2].text is None and got[3].text == "clean"
    assert pii.redacted(df).columns == df.columns and got[1].spans == "x"


def test_long_secrets_are_covered_whole(spark):
    one, two = "a1B2" * 75, "x y " * 80
    df = frame(spark, [(1, f"use token={one} now"), (2, f'use password = "{two}" now')])
    for r in pii.redacted(df).collect():
        assert "a1B2" not in r.text and "x y" not in r.text and r.text.startswith("use ") and r.text.endswith(" now")


def test_redaction_of_many_spans_in_a_long_text(spark):
    one = "some words 日本 before it a.b@c-d.com and 10.0.0.1 then +49 (30) 123-4567 😀 end. "
    text = one * 3000
    began = time.perf_counter()
    got = {r.doc_id: r.text for r in pii.redacted(frame(spark, [(1, text), (2, one)])).collect()}
    assert got[1] == got[2] * 3000 and got[2] == "some words 日本 before it [EMAIL] and [IP] then [PHONE] 😀 end. "
    assert time.perf_counter() - began < 60


def test_added_spans_follow_the_weak_labels(spark, small):
    """Candidates that fail the base rules are added where their votes' posterior is good, and nowhere else."""
    found = pii.candidates(documents(spark, small)).collect()
    every = Counter((s.kind, s.pattern, s.gazetteer, s.context, s["size"]) for r in found for s in r.spans)
    votes = Counter()
    for b, n in every.items():
        votes[b[:4]] += n
    post, _ = pii.reliabilities(dict(votes))
    w = pii.train([(b, n, post[b[:4]]) for b, n in every.items()])
    good = {b for b in every if 1 / (1 + math.exp(-sum(w[x] for x in pii._features(*b)))) >= 0.5}
    want = {r.doc_id: [(s.start, s.kind, s.end) for s in r.spans if s.base or (s.kind, s.pattern, s.gazetteer, s.context, s["size"]) in good] for r in found}
    got = {r.doc_id: [(s.start, s.kind, s.end) for s in r.spans] for r in pii.find_pii(documents(spark, small)).collect()}
    assert got == want


def test_em_tells_reliable_labelers():
    counts = {(0, 1, 1, 1): 900, (0, 0, 0, 0): 300, (0, 1, 1, 0): 40, (0, 0, 0, 1): 30}
    post, model = pii.reliabilities(counts)
    assert post[0, 1, 1, 1] > 0.9 > 0.1 > post[0, 0, 0, 0] and model["email"]["hit"][0] > model["email"]["miss"][0]


# quality and toxicity


def auc(y, s):
    rank = pd.Series(s).rank().to_numpy()
    good = y.sum()
    return (rank[y == 1].sum() - good * (good + 1) / 2) / (good * (len(y) - good))


def test_quality_held_out(spark):
    at = "/root/testdata/sf0.01"
    got = quality.op3_quality(spark, at).join(spark.read.parquet(f"{at}/labels.parquet"), "doc_id").toPandas()
    held = got[got.held_out]
    assert auc(held.quality.to_numpy(), held.score.to_numpy()) > 0.95
    assert (got.held_out == [zlib.crc32(str(i).encode()) % 5 == 0 for i in got.doc_id]).all() and got.score.between(0, 1).all()


def test_toxicity_held_out(spark):
    at = "/root/testdata/sf0.1"  # the held-out fold of sf0.01 has six toxic documents, too few to tell
    got = toxicity.op7_toxicity(spark, at).join(spark.read.parquet(f"{at}/labels.parquet"), "doc_id").toPandas()
    held = got[got.held_out]
    assert held.toxic.sum() > 60 and len(held) < len(got) / 3
    assert (held.predicted[held.toxic == 1] == 1).mean() > 0.8
    assert auc(held.toxic.to_numpy(), held.score.to_numpy()) > 0.9
    assert (held.predicted[held.toxic == 0] == 1).mean() < 0.03
    assert (got.held_out == [zlib.crc32(str(i).encode()) % 5 == 0 for i in got.doc_id]).all()


def test_scores_on_odd_rows(spark):
    df = frame(spark, odd_rows())
    none = spark.createDataFrame([], "doc_id long, quality int, toxic int, text string")
    some = spark.createDataFrame([(k, k % 2, k % 2, "t") for k in range(1, 14)] + [(4, None, None, "t"), (None, 1, 1, "t"), (4, 1, 1, "t")], none.schema)
    for labels in (none, some):
        for got in (quality.score_quality(df, labels), toxicity.score_toxicity(df, labels)):
            rows = got.collect()
            assert len(rows) == df.count() and all(0 <= r.score <= 1 for r in rows)
    assert toxicity.without_toxic(df, some).columns == df.columns
    assert quality.score_quality(df.limit(0), some).count() == toxicity.score_toxicity(df.limit(0), some).count() == 0


def test_restoring_disguised_words(spark, small):
    model = toxicity.CharModel(sum(toxicity.trigram_counts(b) for b in documents(spark, small).select("text").toArrow().to_batches()))
    r = toxicity.Restorer(model)
    for text, want in (("you 1d10t go", "you idiot go"), ("s t u p i d", "stupid"), ("w.o.r.t.h.l.e.s.s", "worthless"), ("stuuuuupid", "stupid"), ("plain words stay.", "plain words stay."), ("4111111111111111", "4111111111111111"), ("st$upid", "stupid"), ("(word", "word")):
        assert r.restore(text) == want
    each = toxicity.Features(model)
    began = time.perf_counter()
    for text in ("中" * 200_000, "ab" * 100_000, "1," * 100_000, "a-" * 100_000, "4#" * 100_000, "x1" * 100_000, "é" * 200_000 + "4a"):
        each.of(text)
    assert time.perf_counter() - began < 30
    assert "=idiot" in each.of("x" * 100 + " 1d10t") and r.restore("h" + "1d10t" * 20).startswith("hidiot")
    for text in ("a (word) of 1d10t!", "s t u p i d, w.o.r.t.h", "x 1d10t #$a4b (a) +t"):  # word by word as whole
        whole = {f for w in toxicity.words(r.restore(text.lower())) for f in toxicity.features(w)}
        assert each.of(text) == whole


# packing


def test_encoder_gives_the_tokenizers_ids(spark, small):
    from bandspark import _tokenizer_assets
    from tokenizers import Tokenizer

    path = str(_tokenizer_assets.path("word_bpe_49k.json"))
    tokenizer, encoder = Tokenizer.from_file(path), packing.Encoder(path)
    assert encoder.merger is not None
    rng = random.Random(4)
    bits = [*"abcdeTHISRE'’\"!?.,;:-_*#<|>0123 \n\t\r\x0b\x00\x1c\x85\xa0", "é", "É", "ß", "ẞ", "Σ", "ς", "İ", "K", "e\u0301", "\u0301", "½", "²", "ª", "µ", "×", "÷", "…", "–", "中", "🙂", "<|endoftext|>", "<|ENDOFTEXT|>", "'ll", "'RE", "the", "ing"]
    texts = ["".join(rng.choices(bits, k=rng.randrange(40))) for _ in range(4000)]
    texts += ["", "a" * 5000, "th" * 3000 + " é", "!?" * 2000, "".join(rng.choices("etaoinshr", k=3000)), " \n\t"]
    texts += [r.text for r in documents(spark, small).select("text").collect()]
    for t in texts:
        assert encoder.encode(t).tolist() == tokenizer.encode(t, add_special_tokens=False).ids, t


def test_packing(spark, small):
    from bandspark import _tokenizer_assets
    from tokenizers import Tokenizer

    path = str(_tokenizer_assets.path("word_bpe_49k.json"))
    encoder = Tokenizer.from_file(path)
    odd = frame(spark, [*odd_rows(), (20, "a<|endoftext|>b ́x\n'll don't"), (21, "tabs\tand spaces")])
    for df in (documents(spark, small), odd):
        got = packing.pack(df, path, fan=2).toPandas()
        want = Counter()
        for i, t in pairs(df):
            ids = np.array([*encoder.encode(t or "", add_special_tokens=False).ids, 0], "<u4")
            for k in range(0, len(ids), 2048):
                want[i, k // 2048, k, len(ids[k : k + 2048]), zlib.crc32(ids[k : k + 2048].tobytes())] += 1
        ids = [None if pd.isna(x) else int(x) for x in got.doc_id]
        assert Counter(zip(ids, got.piece, got.start, got.length, got.ids_crc32, strict=True)) == want
        for _, g in got.groupby("sequence_id"):
            g = g.sort_values("offset")
            end = (g.offset + g.length).tolist()
            assert g.offset.tolist() == [0, *end[:-1]] and end[-1] <= 2048
        assert got.sequence_id.nunique() <= 1.03 * got.length.sum() / 2048 + 2
    assert packing.pack(odd.limit(0), path).count() == 0


def test_packing_in_parts(spark, small):
    from bandspark import _tokenizer_assets

    path = str(_tokenizer_assets.path("word_bpe_49k.json"))
    whole, parts = (packing.pack(documents(spark, small).repartition(5), path, fan=2, most_open=m).toPandas() for m in (100_000, 4))
    for got in (whole, parts):
        assert got.groupby("sequence_id").length.sum().max() <= 2048
        assert got.groupby("sequence_id").apply(lambda g: sorted(g.offset) == [0, *np.cumsum(g.sort_values("offset").length)[:-1]]).all()
    assert parts.length.sum() == whole.length.sum() and parts.sequence_id.nunique() <= 1.2 * whole.sequence_id.nunique()


# decontamination


def test_leaks(spark, small):
    docs, items = documents(spark, small), spark.read.parquet(f"{small}/benchmark.parquet")
    d, b = pairs(docs), [tuple(r) for r in items.collect()]
    found = {(r.doc_id, r.item_id) for r in decontamination.leaks(docs, items).collect()}
    assert {(i, j) for i, t in d for j, x in b if x in t} <= found
    rng = random.Random(3)
    planted = []
    for k in range(len(b)):
        s = list(b[k][1].upper() if k % 2 else b[k][1])
        for _ in range(len(s) // 50):
            p = rng.randrange(len(s))
            s[p] = rng.choice(["", "x", s[p] + "q"])
        planted.append((k, d[k][1][:300] + "".join(s) + d[k][1][300:]))
    got = {(r.doc_id, r.item_id) for r in decontamination.leaks(frame(spark, planted), items).collect()}
    assert {(k, b[k][0]) for k in range(len(b))} <= got
    clean = {i for i, _ in d} - {i for i, _ in found}
    kept = decontamination.decontaminated(docs, items)
    assert {r.doc_id for r in kept.collect()} == clean and kept.columns == docs.columns


def test_leaks_on_odd_rows(spark, small):
    items = spark.createDataFrame([(1, None), (2, ""), (3, "short"), (4, "one two three four five six seven eight")], "item_id long, text string")
    df = frame(spark, odd_rows())
    assert decontamination.leaks(df, items).count() == 0 and decontamination.decontaminated(df, items).count() == df.count()
    assert decontamination.leaks(df, items.limit(0)).count() == 0 and decontamination.leaks(df.limit(0), items).count() == 0


def test_quotes_from_anywhere_in_an_item(spark):
    rng = random.Random(6)
    word = lambda: "".join(rng.choice("abcdefghijkl") for _ in range(rng.randrange(2, 9)))
    item = " ".join(word() for _ in range(60))[:300].strip()
    filler = " ".join(word() for _ in range(50))
    quotes = [(k, filler + " " + item[k : k + 109] + " " + filler) for k in range(len(item) - 109)]
    short = [(1000, "xx tiny item yy"), (1001, "xx tiny  ITEM"), (1002, "tiny itm")]
    items = spark.createDataFrame([(7, item), (8, "tiny item"), (9, "tiny")], "item_id long, text string")
    docs = frame(spark, [*quotes, *short, (2000, filler), (None, quotes[5][1]), (2001, None)])
    for options in ({}, {"block_bytes": 200}):
        got = {(r.doc_id, r.item_id) for r in decontamination.leaks(docs, items, **options).collect()}
        assert got == {(k, 7) for k, _ in quotes} | {(1000, 8), (1001, 8), (None, 7)}
        assert {r.doc_id for r in decontamination.decontaminated(docs, items, **options).collect()} == {1002, 2000, 2001}


def plain_edits(a, b):
    """Least edits between all of a and any part of b."""
    row = [0] * (len(b) + 1)
    for k, x in enumerate(a, 1):
        new = [k]
        for j, y in enumerate(b, 1):
            new.append(min(row[j] + 1, new[-1] + 1, row[j - 1] + (x != y)))
        row = new
    return min(row)


def test_alignment_counts_edits():
    rng = random.Random(9)
    for _ in range(40):
        item = "".join(rng.choice("abcde ") for _ in range(90)).strip()
        s = list(re.sub(" +", " ", item))
        for _ in range(rng.randrange(6)):
            p = rng.randrange(len(s))
            s[p] = rng.choice(["", "z", s[p] + "y"])
        text = "before the text " + "".join(s) + " after it"
        index = decontamination.Index([(1, item)], decontamination.Rule())
        data, starts, _ = decontamination.normal(np.frombuffer(text.encode(), np.uint8), np.array([0, len(text)]))
        want = plain_edits(index.text[0].decode(), data.tobytes().decode())
        got = index.search(data, starts)
        assert [c for *_, c in got] == ([want] if want <= index.edits[0] else [])


# shingle join


def plain_join(rows, width, part):
    sets = {}
    for i, t in rows:
        w = words(t)
        sets[i] = set(zip(*[w[k:] for k in range(width)], strict=False)) if len(w) >= width else ({tuple(w)} if w else set())
    up = {i: i for i in sets}

    def top(x):
        while up[x] != x:
            x = up[x]
        return x

    ids = sorted(sets)
    for k, i in enumerate(ids):
        for j in ids[:k]:
            both = len(sets[i] & sets[j])
            if both and 100 * both >= part * len(sets[i] | sets[j]):
                a, b = top(i), top(j)
                up[max(a, b)] = min(a, b)
    return {i: (len(sets[i]), top(i)) for i in ids}


@pytest.mark.parametrize(("width", "part", "options"), [(3, 90, {}), (5, 80, {"hot": 3, "most": 2}), (3, 60, {"hot": 2, "most": 4})])
def test_ngram_join(spark, small, width, part, options):
    rng = random.Random(5)
    base = [f"w{rng.randrange(200)}" for _ in range(120)]
    near = []
    for k in range(60):
        w = list(base)
        for _ in range(k % 5):
            w[rng.randrange(len(w))] = f"v{rng.randrange(9)}"
        near.append((5000 + k, " ".join(w)))
    for df in (documents(spark, small), frame(spark, near), frame(spark, [r for r in odd_rows() if r[0] is not None])):
        got = {r.doc_id: (r.n_shingles, r.component_id) for r in ngram_join.similar(df, width, part, **options).collect()}
        assert got == plain_join(pairs(df), width, part)


def test_ngram_join_odd(spark):
    df = frame(spark, [(None, "a b c d"), (3, "a b c d"), (1, "a b c d"), (1, "p q r s"), (9, "p q r s")])
    rows = ngram_join.similar(df, 3, 90).collect()
    assert {(r.doc_id, r.component_id) for r in rows} == {(None, None), (3, 1), (1, 1), (9, 1)}
    assert ngram_join.similar(df.limit(0), 3, 90).count() == 0
    kept = ngram_join.first_of_each(df)
    assert kept.columns == df.columns and {r.doc_id for r in kept.collect()} == {None, 1}


def test_ngram_join_finds_a_copy_plus_a_common_passage(spark):
    rng = random.Random(11)
    text = lambda n: " ".join(f"u{rng.randrange(1 << 40)}" for _ in range(n))
    rows = []
    for k in range(150):  # of three-word shingles: 90 in the copy, 100 with the passage, 90 of them shared
        passage, copy = text(12), text(88)
        copy += " " + " ".join(passage.split()[:4])
        rows += [(100 * k, copy), (100 * k + 1, copy + " " + " ".join(passage.split()[4:]) + " " + text(2))]
        rows += [(100 * k + 2 + j, text(60) + " " + passage + " " + text(60)) for j in range(10)]
    want = {i: i - i % 100 if i % 100 < 2 else i for i, _ in rows}
    assert all(len(t.split()) in (92, 102, 132) for _, t in rows)
    assert {r.doc_id: r.component_id for r in ngram_join.similar(frame(spark, rows), 3, 90).collect()} == want


def test_word_hashes_tell_patterned_words_apart(spark):
    one, two = "ab", "ba"
    for _ in range(9):
        one, two = one + two, two + one  # words on which polynomial hashes modulo a power of two agree
    words_ = [one, two, one + two, "a" * 600, "a" * 601, "A" * 600, "x", "", "aaaaaaaa", "aaaaaaaab", "a\0", "a"]
    text = " ".join(words_).encode()
    h, n = ngram_join.word_hashes(np.frombuffer(text, np.uint8), np.array([0, len(text)]))
    assert n.tolist() == [11] and len(set(h.tolist())) == 10
    rows = [(1, " ".join([one] * 5)), (2, " ".join([two] * 5)), (3, " ".join([one.upper()] * 7))]
    assert {r.doc_id: r.component_id for r in ngram_join.similar(frame(spark, rows), 3, 90).collect()} == {1: 1, 2: 2, 3: 1}


def test_tokens_are_confirmed_by_a_second_hash():
    t = np.array([5, 7, 5, 9], np.uint64)
    assert ngram_join.confirmed(t, np.array([1, 2, 1, 3], np.uint64)).tolist() == t.tolist()
    got = ngram_join.confirmed(t, np.array([1, 2, 8, 3], np.uint64)).tolist()
    assert len(set(got)) == 4


def test_ngram_join_of_a_long_chain(spark):
    rng = random.Random(2)
    words_ = [f"c{k}" for k in range(900)]
    rows = [(i, " ".join(words_[4 * k : 4 * k + 120])) for k, i in enumerate(rng.sample(range(10_000), 190))]
    want = plain_join(rows, 3, 90)
    assert len({c for _, c in want.values()}) == 1
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in ngram_join.similar(frame(spark, rows), 3, 90, most_tokens=4000).collect()}
    assert got == want


@pytest.mark.parametrize("options", [{}, {"hot": 3, "most": 4}])
def test_ngram_join_counts_every_link(spark, small, options):
    rng = random.Random(9)
    base = [f"w{rng.randrange(500)}" for _ in range(120)]
    rows = []
    for k in range(70):
        w = list(base)
        for _ in range(k % 4):
            w[rng.randrange(len(w))] = f"v{rng.randrange(30)}"
        rows.append((k, " ".join(w)))
    rows += [(None, " ".join(base)), (200, ""), (201, "alone")]
    for part in (80, 93):
        sets = {i: {*zip(words(t), words(t)[1:], words(t)[2:], strict=False)} or {*words(t)} for i, t in rows if i is not None}
        want = {i: sum(100 * len(a & b) >= part * len(a | b) > 0 for b in sets.values()) - (len(a) > 0) for i, a in sets.items()}
        assert max(want.values()) > 30
        got = ngram_join.similar(frame(spark, rows), 3, part, **options).collect()
        assert {r.doc_id: r.links for r in got} == {**want, None: 0}
        assert len(got) == len(rows)


def test_ngram_join_moves_only_texts_that_may_link(spark, monkeypatch):
    rng = random.Random(4)
    text = lambda: [f"w{rng.randrange(12)}" for _ in range(rng.randrange(55, 65))]
    rows = [(k, text()) for k in range(200)]  # shingles of few words: prefixes meet by chance
    rows += [(1000 + k, [*rows[k][1][:-1], "v"]) for k in range(10)]
    rows = [(i, " ".join(t)) for i, t in rows]
    moved, saved = [], ngram_join.saved

    def counted(df, name):
        if name == "links":
            plan = df._jdf.queryExecution().analyzed().children().head()
            moved.append(spark._jvm.org.apache.spark.sql.classic.Dataset.ofRows(spark._jsparkSession, plan).count())
        return saved(df, name)

    monkeypatch.setattr(ngram_join, "saved", counted)
    for options in ({}, {"hot": 3, "most_hot": 5}):
        got = {r.doc_id: (r.n_shingles, r.component_id) for r in ngram_join.similar(frame(spark, rows), 3, 90, **options).collect()}
        assert got == plain_join(rows, 3, 90) and {got[1000 + k][1] for k in range(10)} == set(range(10))
        assert moved[-1] < 100


def test_ngram_join_sifts_no_link_away():
    rng = np.random.default_rng(3)
    for part in (30, 80, 90):
        pool = rng.integers(0, 1 << 63, 1500, dtype=np.uint64) * np.uint64(2)
        sets = [np.sort(rng.choice(pool, int(n), replace=False)) for n in rng.choice([1, 5, 40, 300, 700], 60)]
        for k in range(0, 60, 3):  # near copies of some
            sets.append(np.unique(np.concatenate([sets[k][: -(-len(sets[k]) * 19 // 20)], rng.choice(pool, 3)])))
        marks = [b"" if k % 11 == 0 else ngram_join._marks(s) for k, s in enumerate(sets)]  # some whose counts are not known
        below = [rng.choice(20, k % 3, replace=False).astype(np.int64) for k in range(len(sets))]
        n, side = np.array([len(s) for s in sets]), rng.integers(0, 2, len(sets))
        for sides in (None, side):
            linked = set()
            for a in range(len(sets)):
                for b in range(a):
                    both = len(np.intersect1d(sets[a], sets[b]))
                    if 100 * both >= part * (n[a] + n[b] - both) and not {*below[a]} & {*below[b]} and (sides is None or side[a] != side[b]):
                        linked |= {a, b}
            got = set(np.flatnonzero(ngram_join._near(n, marks, part, 100, below, sides)).tolist())
            assert linked and linked <= got
            assert part < 80 or len(got) < len(sets)


def test_components_of_long_chains(spark):
    ids = list(range(600))
    random.Random(3).shuffle(ids)
    rows = [*zip(ids, ids[1:], strict=False), *((1000 + k, 2000 + j) for k in range(3) for j in range(40)), (7, 7), (5000, 5000)]
    got = {r.id: r.component_id for r in components(spark.createDataFrame(rows, "a long, b long")).collect()}
    assert got == {**dict.fromkeys(ids, 0), **dict.fromkeys([1000, 1001, 1002, *range(2000, 2040)], 1000)}


# chat


def test_chat_round_trip(spark, small):
    rows = [(1, 1, "assistant", "<|turn|>x\\</s>"), (1, 0, "user", None), (1, 1, "assistant", "<|turn|>x\\</s>"), (2, None, None, ""), (None, 3, "user", "[INST]"), (None, 3, "system", "<s>\\\\<|text|>")]
    rows += [(3, k, "user" if k % 2 else "assistant", f"turn {k} </s>") for k in range(200)]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")
    for template in ("tagged", "bracketed"):
        got = {r.conv_id: r for r in chat.digested(df, template).collect()}
        for conv in {r[0] for r in rows}:
            mine = sorted(((t is not None, t or 0, r or "", x or "") for c, t, r, x in rows if c == conv))
            turns = [(r, x) for _, _, r, x in mine]
            loss = "".join(x for r, x in turns if r == "assistant")
            assert got[conv].turns_sha256 == hashlib.sha256("".join(f"{r}\n{x}\n" for r, x in turns).encode()).hexdigest()
            assert (got[conv].loss_chars, got[conv].loss_sha256) == (len(loss), hashlib.sha256(loss.encode()).hexdigest())
            assert (got[conv].n_turns, got[conv].formatted_chars) == (len(turns), len(chat.TEMPLATES[template](turns)))
    parts = chat.formatted(df).where("conv_id = 3").orderBy("start").collect()
    assert "".join(r.part for r in parts) == chat.TEMPLATES["tagged"]([("user" if k % 2 else "assistant", f"turn {k} </s>") for k in range(200)])
    assert chat.digested(df.limit(0)).count() == 0


def test_rewriting_template_is_found():
    spans = chat.Spans(chat.counting)
    with pytest.raises(chat.RewritesHistory):
        spans.add("user", "hello")
    late = chat.Spans(lambda turns: "".join(t + ";" for _, t in turns).replace("b;", "B;") if len(turns) > 2 else "".join(t + ";" for _, t in turns))
    late.add("user", "a")
    late.add("user", "b")
    with pytest.raises(chat.RewritesHistory):
        late.add("user", "c")


def test_probe_is_never_part_of_a_conversation(spark):
    rows = [(1, 0, "a\ue0f1\ue0f2\ue0f2", "\ue0f2\ue0f1\ue0f2"), (1, 1, "assistant", "\ue0f1\ue0f2" * 3)]
    got = chat.digested(spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")).first()
    assert got.turns_sha256 == hashlib.sha256("".join(f"{r}\n{t}\n" for *_, r, t in rows).encode()).hexdigest() and got.loss_chars == 6


def test_extra_columns_do_not_clash(spark, small):
    turns = spark.createDataFrame([(1, 0, "user", "a", 7, "x"), (1, 1, "assistant", "b", 8, "y")], "conv_id long, turn long, role string, text string, n_turns int, part string")
    assert chat.digested(turns).first().loss_chars == 1 and chat.formatted(turns).count() == 2
    v = spark.read.parquet(f"{small}/embeddings.parquet").limit(30)
    more = v.selectExpr("*", "1 AS id", "2 AS rank", "3 AS query_id", "4 AS score")
    assert ann.nearest(more, more, k=3).count() == 90 == ann.nearest(more, more, k=3, block=8).count()


def test_templates_are_followed_over_long_conversations():
    latest = chat.Spans(lambda turns: "".join(t + ";" for _, t in turns[-100:]))
    for k in range(100):
        latest.add("user", f"t{k}")
    with pytest.raises(chat.RewritesHistory):
        latest.add("user", "t100")
    number = lambda turns: "".join(f"{k} {t}\n" for k, (_, t) in enumerate(turns))
    spans, turns = chat.Spans(number), [("user", f"t{k}") for k in range(150)]
    assert "".join(spans.add(*t)[0] for t in turns) == number(turns)


# scores by a language model


def test_ppm_base_score(spark, small):
    for df in (documents(spark, small), frame(spark, odd_rows())):
        rows = pairs(df)
        held = lambda i: zlib.crc32(("" if i is None else str(i)).encode()) % 10 == 0
        c = Counter(w for i, t in rows if not held(i) for w in [*words(t), None])
        total, kinds = sum(c.values()), len(c)
        want = Counter()
        for i, t in rows:
            w = [*words(t), None]
            want[i, held(i), len(w), sum(c[x] > 0 for x in w), total, round(sum(math.log10((c[x] + 0.1) / (total + 0.1 * (kinds + 1))) for x in w), 5)] += 1
        got = ppm.score_documents(df, shard_bytes=1 << 16).collect()
        assert Counter((r.doc_id, r.held_out, r.n_tokens, r.n_known, r.train_tokens, round(r.base_score, 5)) for r in got) == want
        assert all(r.score < 0 for r in got)
    assert ppm.score_documents(df.limit(0)).count() == 0


def test_ppm_probabilities_sum_to_one(spark):
    model = ppm.train(spark.createDataFrame([("abracadabra abracadabra",), ("abc é",), (None,)], "text string"))
    assert np.allclose((10.0 ** model.log.reshape(-1, ppm.A)).sum(1), 1, atol=1e-4)
    trie = ppm.Trie(3)
    trie.code_length(b"abracadabra abracadabra")
    for context in (b"", b"a", b"bra", b"zzz"):
        assert math.isclose(sum(trie.probability(context, s) for s in range(257)), 1, rel_tol=1e-9)
    assert trie.code_length(b"abracadabra", learn=False) > ppm.Trie(3).code_length(b"abracadabra")
    one = spark.createDataFrame([("ab" * 40,)], "text string")
    model = ppm.train(one)
    score = lambda t: model.score(np.frombuffer(t, np.uint8), np.array([0, len(t)]))[0]
    assert score(b"abababab") > score(b"abbaabba")


def test_ppm_keeps_every_context(spark):
    rng = random.Random(4)
    texts = ["".join(rng.choice("abcdefgh") for _ in range(150)) for _ in range(60)] + ["", None]
    seen = {k: Counter() for k in range(ppm.LONG + 1)}
    raw = lambda t: b"\0" * ppm.LONG + (t or "").encode() + b"\0"
    held = [zlib.crc32(str(i).encode()) % 10 == 0 for i in range(len(texts))]
    for t in (t for t, h in zip(texts, held, strict=True) if not h):
        for j in range(ppm.LONG, len(raw(t))):
            for k in seen:
                seen[k][raw(t)[j - k : j + 1]] += 1
    every = bytes({*b"abcdefgh", 0})

    def probability(context, symbol):
        p = dict.fromkeys(every, 1 / ppm.A)
        for k in range(ppm.LONG + 1):
            c = {s: n for s in every if (n := seen[k][context[len(context) - k :] + bytes([s])])}
            left = 1 - sum(p[s] for s in c)
            if c:
                p = {s: c[s] / (sum(c.values()) + len(c)) if s in c else len(c) / (sum(c.values()) + len(c)) * p[s] / left for s in every}
        return p[symbol]

    want = [sum(math.log10(probability(raw(t)[j - ppm.LONG : j], raw(t)[j])) for j in range(ppm.LONG, len(raw(t)))) for t in texts]
    for size in (1 << 11, 1 << 20):
        got = {r.doc_id: r.score for r in ppm.score_documents(frame(spark, list(enumerate(texts))), shard_bytes=size).collect()}
        assert np.allclose([got[i] for i in range(len(texts))], want, rtol=1e-4)


# nearest neighbours


def test_ann(spark, small):
    v = spark.read.parquet(f"{small}/embeddings.parquet")
    q = v.where("vec_id % 20 = 0")
    exact = {(r.query_id, r.rank): r.vec_id for r in ann.nearest_exact(v, q).collect()}
    x = {r.vec_id: np.array(r.embedding, float) for r in v.collect()}
    for i in list(x)[:200:20]:
        if i % 20 == 0:
            best = sorted((-float(np.cumsum(x[i] * y)[-1]), j) for j, y in x.items() if j != i)[:20]
            assert [j for _, j in best] == [exact[i, k] for k in range(1, 21)]
    near = [(r.query_id, r.vec_id) for r in ann.nearest(v, q, rerank=40).collect()]
    true = {(i, j) for (i, _), j in exact.items()}
    assert len(true & set(near)) / len(true) >= 0.9


def test_ann_odd(spark):
    nan, inf = float("nan"), float("inf")
    rows = [(0, [1.0, 2.0, 0.0]), (1, [1.0, 2.0, 0.0]), (2, None), (3, [0.0, 0.0, 0.0]), (4, [nan, 1.0, 1.0]), (5, [1.0, None, 2.0]), (6, [inf, 0.0, 1.0]), (7, [1.0]), (8, [3.0, 0.0, 1.0]), (0, [9.0, 9.0, 9.0]), (None, [1.0, 1.0, 1.0]), (9, [3.0, 0.0, 1.0])]
    v = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    got = [(r.rank, r.vec_id, r.score) for r in ann.nearest(v, v.where("vec_id = 1")).orderBy("rank").collect()]
    assert got == [(1, 0, 27.0), (2, 0, 5.0), (3, 8, 3.0), (4, 9, 3.0)]
    assert ann.nearest(v.limit(0), v).count() == 0 and ann.nearest(v, v.limit(0)).count() == 0


def test_quantiser_prefers_parallel_accuracy():
    rng = np.random.default_rng(3)
    x = rng.normal(size=(3000, 16))
    x /= np.linalg.norm(x, axis=1, keepdims=True)

    def parallel(book):
        codes = book._assign(book._cut(x))
        y = np.stack([book.centres[k][codes[:, k]] for k in range(book.m)], 1).reshape(len(x), -1)
        return (((x - y) * x).sum(1) ** 2).mean()

    assert parallel(ann.Codebook(x, threshold=0.5)) < parallel(ann.Codebook(x, threshold=0.0))
