"""The pipeline on a small table: every stage against a plain rendering of its rules, with the models that the stage learned."""

import math
import re

import corpus_pipeline
import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from partfuse.llm import decontam, langid, mixing, neardup, quality
from tests.llm.test_operators import brute_components, brute_leaks, brute_quality

D = "/root/testdata/sf0.001"


def plain_quality(t, model):
    t = t or ""
    n, _, _, _, repeated = brute_quality(t)
    b = t.encode()
    h = [((b[i] | b[i + 1] << 8 | b[i + 2] << 16) * 0x9E3779B1 % (1 << 32)) >> 18 for i in range(len(b) - 2)]
    ratio = sum(int(model.weights[x]) for x in h) / max(1, len(h)) / quality.SCALE
    return n >= 50 and 100 * repeated <= 50 * n and ratio >= model.threshold


def plain_language(t, model):
    """(language or und, probability) byte by byte."""
    plain = [32 if c in (32, *range(9, 14)) or 33 <= c < 127 and not chr(c).isalpha() else c + 32 if 65 <= c <= 90 else c for c in (t or "").encode()]
    total, n = [0] * len(model.languages), 0
    for k in langid.ORDERS:
        for i in range(len(plain) - k + 1):
            gram = plain[i : i + k]
            if 32 in gram[1:-1] or k == 2 and gram == [32, 32]:
                continue
            h = k
            for c in gram:
                h = ((h ^ c) * 0x01000193) % (1 << 32)
            h ^= h >> 15
            h = (h * 0x85EBCA6B % (1 << 32)) >> (32 - langid.BITS)
            n += 1
            for c in range(len(total)):
                total[c] += int(model.table[c][h])
    if not any(c.isalpha() for c in t or ""):
        return "und", 0.0
    z = [x / (langid.SCALE * max(1, n)) / model.temperature for x in total]
    p = [math.exp(x - max(z)) for x in z]
    return model.languages[p.index(max(p))], max(p) / sum(p)


def plain_posteriors(t, model):
    """Posteriors in GRID-ths and tokens."""
    t = t or ""
    words = re.split(mixing._SEPARATORS, t.lower())
    tokens = len([w for w in words if w])
    size = max(1, len(t))
    measures = [math.sqrt(min(1, len(re.findall(r"[#*$%&|<>!]", t)) / size)), math.sqrt(min(1, len(re.findall("[A-Z]", t)) / size)), len(set(words)) / len(words), math.log1p(len(words)) / 10]
    z = []
    for d in range(len(model.domains)):
        own = sum(model.word_weights[d][xxhash.xxh64_intdigest(w.encode(), 42) - (1 << 64 if xxhash.xxh64_intdigest(w.encode(), 42) >> 63 else 0) & (mixing.BUCKETS - 1)] for w in words) / len(words)
        z.append(own + sum(x * w for x, w in zip(measures, model.measure_weights[d], strict=True)) + model.intercepts[d])
    p = [1 / sum(math.exp(min(700, o - x)) for o in z) for x in z]
    p = [math.floor(x * mixing.GRID + 0.5) for x in p[:-1]]
    p[-1] -= max(0, sum(p) - mixing.GRID)
    return [*p, mixing.GRID - sum(p)], tokens


def test_pipeline_equals_plain_stages(spark):
    docs, labels = spark.read.parquet(f"{D}/documents.parquet"), spark.read.parquet(f"{D}/labels.parquet")
    items = [tuple(r) for r in spark.read.parquet(f"{D}/benchmark.parquet").select("item_id", "text").collect()]
    columns, stages = docs.columns, dict(corpus_pipeline.STAGES)
    assert list(stages) == ["quality_rules", "language_id", "minhash_near_dedup", "decontamination", "mixing"]
    known = {r["doc_id"]: r for r in labels.collect()}
    for name, stage in stages.items():
        rows = [(r["doc_id"], r["text"]) for r in docs.collect()]
        if name == "quality_rules":
            model = quality.fit(docs, labels)
            want = {i for i, t in rows if plain_quality(t, model)}
        elif name == "language_id":
            model = langid.fit(docs)
            found = {i: plain_language(t, model) for i, t in rows}
            want = {i for i, (lang, p) in found.items() if lang != "und" and p >= model.reject_below}
            said = {r["doc_id"]: (r["lang_pred"], r["score"]) for r in langid.identify(docs, model, ["doc_id"]).collect()}
            assert all(said[i][0] == v[0] and said[i][1] == pytest.approx(v[1], rel=1e-9) for i, v in found.items())
        elif name == "minhash_near_dedup":
            want = {i for i, (_, root) in brute_components(rows, 5, 80).items() if root == i}
        elif name == "decontamination":
            want = {i for i, _ in rows} - {x[0] for x in brute_leaks(rows, items)}
        else:
            model, _ = mixing.fit(docs, labels)
            totals, want, copies = np.zeros(len(model.domains)), set(), {}
            for i, t in rows:
                p, n = plain_posteriors(t, model)
                rate = model.rates[p[0] * (mixing.GRID + 1) + p[1]]
                totals += np.array(p) / mixing.GRID * n * rate
                h = xxhash.xxh64_intdigest(b"mixing", xxhash.xxh64_intdigest(str(i).encode(), 42))
                copies[i] = math.floor(rate) + (h % (1 << 30) / (1 << 30) < rate - math.floor(rate))
                want |= {i} if copies[i] else set()
            assert np.abs(totals - model.targets).max() <= (model.gap + 1e-6) * sum(model.targets)
        out = corpus_pipeline.materialise(stage(spark, docs, D), f"test-{name}")
        assert out.columns[: len(columns)] == columns and (name == "mixing" or out.columns == columns)
        got = out.collect()
        assert {r["doc_id"] for r in got} == want and len(got) == len(want)
        if name == "mixing":
            assert {r["doc_id"]: r["mix_copies"] for r in got} == {i: c for i, c in copies.items() if c}
        docs = out
    whole = corpus_pipeline.run(spark, D)
    assert {r["doc_id"] for r in whole.collect()} == want
    assert any(known[i]["quality"] == 1 and known[i]["toxic"] == 0 for i in want if i in known)


def test_stages_stand_odd_rows(spark):
    """Null, empty and repeated rows, a null id, and columns with the names that operators use."""
    docs = spark.read.parquet(f"{D}/documents.parquet").limit(60)
    extra = "cast(null as string) AS words, 1 AS tokens, 2 AS bucket, 'x' AS __text, 'y' AS __id, 3 AS kept, 4 AS mix_rate, 5 AS item_id, 6 AS p_toxic, 7 AS rep"
    odd = docs.selectExpr("*", *extra.split(", "))
    null = odd.limit(1).withColumn("text", F.lit(None).cast("string")).withColumn("doc_id", F.lit(-1).cast("bigint"))
    blank = odd.limit(1).withColumn("text", F.lit("")).withColumn("doc_id", F.lit(-2).cast("bigint"))
    unknown = odd.limit(1).withColumn("doc_id", F.lit(None).cast("bigint")).withColumn("lang", F.lit(None).cast("string"))
    odd = odd.unionByName(null).unionByName(blank).unionByName(unknown).unionByName(odd.limit(3))
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, odd, D)
        assert out.columns[: len(odd.columns)] == odd.columns
        assert 0 < out.count() <= odd.count(), name
        empty = stage(spark, odd.limit(0), D)
        assert empty.count() == 0 and empty.columns == out.columns
    assert stage(spark, odd, D).columns[-2:] == ["_mix_rate", "mix_copies"]


def test_corpus_parts_agree(spark):
    """What a stage keeps is clean by the next look of its own operator."""
    docs = spark.read.parquet(f"{D}/documents.parquet")
    deduped = corpus_pipeline.materialise(neardup.keep_first(docs), "test-near")
    assert neardup.near_duplicates(deduped).filter("not kept").count() == 0
    bench = spark.read.parquet(f"{D}/benchmark.parquet")
    assert decontam.find_leaks(decontam.drop_leaks(docs, bench), bench).count() == 0
