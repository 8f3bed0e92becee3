"""The pipeline against plain versions of its stages, and on odd rows."""

import random
import re
import zlib
from collections import Counter

import numpy as np
import pytest

import corpus_pipeline
from test_operators import base_spans, odd_rows, plain_join

from bandspark.llm import decontamination, ngram_join, pii, toxicity


TOKENIZER = "word_bpe_49k.json"


def plain_pack(rows):
    from bandspark import _tokenizer_assets
    from tokenizers import Tokenizer

    encoder, out = Tokenizer.from_file(str(_tokenizer_assets.path(TOKENIZER))), Counter()
    for i, t in rows:
        ids = np.array([*encoder.encode(t or "", add_special_tokens=False).ids, 0], "<u4")
        for k in range(0, len(ids), 2048):
            out[i, k // 2048, k, len(ids[k : k + 2048]), zlib.crc32(ids[k : k + 2048].tobytes())] += 1
    return out


def plain_redacted(text, spans):
    out, at = [], 0
    for s in spans:
        if s.start >= at:
            out += [text[at : s.start], f"[{pii.KINDS[s.kind].upper()}]"]
        at = max(at, s.end)
    return "".join(out) + text[at:]


def holds_an_item(text, items):
    data, starts, _ = decontamination.normal(np.frombuffer(text.encode(), np.uint8), np.array([0, len(text.encode())]))
    return bool(decontamination.Index(items, decontamination.Rule()).search(data, starts))


def test_pipeline_is_its_stages(spark, small):
    docs, labels, benchmark = (spark.read.parquet(f"{small}/{t}.parquet") for t in ("documents", "labels", "benchmark"))
    rows = {r.doc_id: r.text for r in docs.collect()}
    toxic = {r.doc_id for r in toxicity.score_toxicity(docs, labels).collect() if r.predicted}
    rows = {i: t for i, t in rows.items() if i not in toxic}
    rows = {i: rows[i] for i, (_, c) in plain_join(list(rows.items()), 5, 80).items() if c == i}
    items = [(r.item_id, r.text) for r in benchmark.collect()]
    rows = {i: t for i, t in rows.items() if not holds_an_item(t, items)}
    kept = spark.createDataFrame(list(rows.items()), "doc_id long, text string")
    spans = {r.doc_id: r.spans for r in pii.find_pii(kept).collect()}
    want = plain_pack([(i, plain_redacted(t, spans[i])) for i, t in rows.items()])
    got = Counter((r.doc_id, r.piece, r.start, r.length, r.ids_crc32) for r in corpus_pipeline.run(spark, small).collect())
    assert got == want and 0 < len(toxic) < 40 and any(spans.values())


@pytest.fixture
def odd_tables(spark, tmp_path):
    def make(rows, labels=(), items=()):
        clash = "doc_id long, text string, lang string, source string, n_chars long, key string, rep long, component_id long, n int, _row string, spans string, held_out boolean, bin long, print1 long"
        spark.createDataFrame([(i, t, None, "s", len(t or ""), "k", 1, 2, 3, "r", "p", True, 4, 5) for i, t in rows], clash).write.mode("overwrite").parquet(f"{tmp_path}/documents.parquet")
        spark.createDataFrame(list(labels), "doc_id long, quality int, toxic int").write.mode("overwrite").parquet(f"{tmp_path}/labels.parquet")
        spark.createDataFrame(list(items), "item_id long, text string").write.mode("overwrite").parquet(f"{tmp_path}/benchmark.parquet")
        return str(tmp_path)

    return make


def test_odd_rows(spark, odd_tables):
    rng = random.Random(1)
    leaked = " ".join("".join(rng.choice("abcdefgh") for _ in range(6)) for _ in range(40))
    secret = " ".join(f"w{rng.randrange(10**9)}" for _ in range(30)) + " mail me at a.b@example.com"
    rows = [*odd_rows(), (50, "before " + leaked + " after"), (51, secret), (None, None), (52, "z" * 300_000)]
    at = odd_tables(rows, items=[(1, leaked), (2, None)])
    stages = {}
    docs = spark.read.parquet(f"{at}/documents.parquet")
    for name, stage in corpus_pipeline.STAGES[:-1]:
        docs = stage(spark, docs, at)
        assert docs.columns == spark.read.parquet(f"{at}/documents.parquet").columns
        stages[name] = Counter(r.doc_id for r in docs.select("doc_id").collect())
    assert stages["toxicity"] == Counter(i for i, _ in rows)
    assert stages["near_duplicates"] == stages["toxicity"] - Counter([7, 9])
    assert stages["decontamination"] == stages["near_duplicates"] - Counter([50])
    assert docs.where("doc_id = 51").first().text.endswith("mail me at [EMAIL]") and re.match("w", docs.where("doc_id = 51").first().text)
    assert {r.n_chars for r in docs.where("doc_id = 51").collect()} == {len(docs.where("doc_id = 51").first().text)}
    got = corpus_pipeline.run(spark, at).collect()
    assert Counter(r.doc_id for r in got if r.piece == 0) == stages["decontamination"]


def test_empty_tables(spark, odd_tables):
    assert corpus_pipeline.run(spark, odd_tables([])).count() == 0
    assert corpus_pipeline.run(spark, odd_tables([(1, None), (2, "one text")], [(1, 1, None)])).count() == 2


def test_stages_one_by_one(spark, small):
    docs = spark.read.parquet(f"{small}/documents.parquet")
    kept = corpus_pipeline.STAGES[0][1](spark, docs, small)
    scores = toxicity.score_toxicity(docs, spark.read.parquet(f"{small}/labels.parquet"))
    assert {r.doc_id for r in kept.collect()} == {r.doc_id for r in scores.where("predicted = 0").collect()}
    rows = [(r.doc_id, r.text) for r in docs.collect()]
    first = {c for _, c in plain_join(rows, 5, 80).values()}
    assert {r.doc_id for r in corpus_pipeline.STAGES[1][1](spark, docs, small).collect()} == first
    items = [r.text for r in spark.read.parquet(f"{small}/benchmark.parquet").collect()]
    clean = {r.doc_id for r in corpus_pipeline.STAGES[2][1](spark, docs, small).collect()}
    assert not clean & {i for i, t in rows if any(x in t for x in items)} and len(clean) > 0.9 * len(rows)
    redacted = {r.doc_id: r.text for r in corpus_pipeline.STAGES[3][1](spark, docs, small).collect()}
    for i, t in rows:
        assert not base_spans(redacted[i])
        if not re.search(r"[0-9@=]", t):
            assert redacted[i] == t


def test_near_duplicates_move_few_texts(spark, monkeypatch):
    rng = random.Random(6)
    text = lambda: [f"w{rng.randrange(4)}" for _ in range(rng.randrange(75, 85))]
    rows = [(k, text()) for k in range(80)]
    rows += [(500 + k, [*rows[k][1][:-1], "v"]) for k in range(5)]
    rows = [(i, " ".join(t)) for i, t in rows]
    moved, saved = [], ngram_join.saved

    def counted(df, name):
        if name == "links":
            plan = df._jdf.queryExecution().analyzed().children().head()
            moved.append(spark._jvm.org.apache.spark.sql.classic.Dataset.ofRows(spark._jsparkSession, plan).count())
        return saved(df, name)

    monkeypatch.setattr(ngram_join, "saved", counted)
    kept = corpus_pipeline.drop_near_duplicates(spark, spark.createDataFrame(rows, "doc_id long, text string"), "")
    assert sorted(r.doc_id for r in kept.collect()) == list(range(80))
    assert moved[0] < 60


@pytest.mark.parametrize("stage", [f for _, f in corpus_pipeline.STAGES])
def test_stages_send_light_batches(spark, small, stage):
    key = "spark.sql.execution.arrow.maxBytesPerBatch"

    def size(batches):
        import pyarrow as pa

        for b in batches:
            yield pa.RecordBatch.from_pydict({"bytes": [b.nbytes]})

    big = spark.range(0, 2000, 1, 1).selectExpr("repeat('text ', 2000) AS text")
    try:
        spark.conf.unset(key)
        docs = spark.read.parquet(f"{small}/documents.parquet").limit(5)
        stage(spark, docs, small)
        assert max(r.bytes for r in big.mapInArrow(size, "bytes long").collect()) < 1 << 22
        spark.conf.set(key, "1000000")
        stage(spark, docs, small)
        assert spark.conf.get(key) == "1000000"
    finally:
        spark.conf.unset(key)


def test_near_duplicates_shuffle_shared_tokens_few_times_a_step(spark, monkeypatch):
    rng = random.Random(6)
    rows = [(k, " ".join(f"w{rng.randrange(4)}" for _ in range(rng.randrange(75, 85)))) for k in range(200)]
    store, bus, saved = spark._jsc.sc().statusStore(), spark._jsc.sc().listenerBus(), ngram_join.saved
    steps, shared = {}, []

    def written():
        bus.waitUntilEmpty()
        stages = store.stageList(None, False, False, spark.sparkContext._gateway.new_array(spark._jvm.double, 0), None)
        return {stages.apply(k).stageId(): stages.apply(k).shuffleWriteRecords() for k in range(stages.size())}

    def counted(df, name):
        before = written()
        out = saved(df, name)
        steps[name] = max(steps.get(name, 0), sum(n for k, n in written().items() if k not in before))
        if name == "shared":
            shared.append(out.count())
        return out

    monkeypatch.setattr(ngram_join, "saved", counted)
    old = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        kept = corpus_pipeline.drop_near_duplicates(spark, spark.createDataFrame(rows, "doc_id long, text string"), "")
        assert kept.count() == 200
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", old)
    assert max(steps[x] for x in steps if x in ("home", "inside", "matrix", "opened")) < 3 * shared[0]


def test_run(spark, small):
    out = corpus_pipeline.run(spark, small).toPandas()
    assert {"doc_id", "piece", "sequence_id", "offset"} <= set(out.columns) and len(out)
