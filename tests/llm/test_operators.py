"""The training-data operators against brute force, planted cases and edge rows."""

import math
import random
import re
import zlib
from collections import Counter

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from partfuse.llm import decontam, katz, langid, licenses, mixing, neardup, quality, toxicity, urls, warc
from partfuse.llm.common import fold, table
from partfuse.llm.components import connected_components
from partfuse.llm.queries import URL_RULES, op4_katz_backoff
from partfuse.llm.textkernel import blocks, words_hash

WORD = re.compile(r"[^\x20\x09-\x0D]+")
RNG = np.random.default_rng(3)
VOCAB = ["".join(RNG.choice(list("abcdefgh"), 4)) for _ in range(300)]


def prose(n, seed):
    return " ".join(np.random.default_rng(seed).choice(VOCAB, n))


#: Null, empty, blank, one word, repeated rows, a long text, and texts that share most words.
TEXTS = [None, "", "  \n\t", "one", "two words", prose(60, 1), prose(60, 1), prose(60, 1) + " tail", prose(30000, 2), prose(200, 3), prose(200, 3).replace(VOCAB[5], "x"), prose(80, 4) + "\n" + prose(80, 4), "É ñ ß 中文"]


@pytest.fixture(scope="module")
def docs(spark):
    rows = [(i, t, "en", "src0", 0, f"clash{i}") for i, t in enumerate(TEXTS)]
    return spark.createDataFrame([*rows, rows[5]], "doc_id long, text string, lang string, source string, n_chars long, score string")


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], "doc_id long, text string, lang string, source string, n_chars long, score string")


def labels_of(spark, rows):
    return spark.createDataFrame(rows, "doc_id long, quality int, toxic int")


def test_kernel_words_equal_regex():
    texts = [t or "" for t in TEXTS]
    for b in blocks(pa.array(texts)):
        for i in range(b.docs):
            words = [w.decode() for w in (b.buf[s:e].tobytes() for s, e in zip(b.begin[b.offsets[i] : b.offsets[i + 1]], b.end[b.offsets[i] : b.offsets[i + 1]], strict=True))]
            lowered = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in texts[b.first + i])
            assert words == WORD.findall(lowered)
            assert list(b.hash[b.offsets[i] : b.offsets[i + 1]]) == list(words_hash(words))


# --- quality rules -----------------------------------------------------------------------------------------------------


def brute_quality(t):
    t = t or ""
    words = WORD.findall(t)
    windows = Counter(tuple(words[i : i + 3]) for i in range(len(words) - 2))
    covered = {j for i in range(len(words) - 2) if windows[tuple(words[i : i + 3])] > 1 for j in range(i, i + 3)}
    seen, dup = set(), 0
    for line in t.split("\n"):
        if WORD.search(line):
            dup += line in seen
            seen.add(line)
    return len(words), sum(map(len, words)), len(re.findall(r"[#*$%&|<>]", t)), dup, len(covered)


def test_quality_base_rules(spark, docs):
    extra = spark.createDataFrame([(100, "a b c\na b c\n\n x|y # a b c", "en", "s", 0, "")], docs.schema)
    model = quality.RatioModel(np.zeros(quality.BUCKETS, np.int64))
    for r in quality.score_quality(docs.unionByName(extra), model).join(docs.unionByName(extra).select("doc_id", "text").distinct(), "doc_id").collect():
        want = brute_quality(r["text"])
        assert tuple(r[1:6]) == want
        assert r["base_failed"] == (want[0] < 50 or 100 * want[4] > 50 * want[0])


def test_quality_model_rejects_junk(spark, empty):
    good = [(i, prose(100, 50 + i), "en", "s", 0, "") for i in range(60)]
    bad = [(100 + i, " ".join(w + "%%%" for w in prose(100, 500 + i).split()), "en", "s", 0, "") for i in range(20)]
    d = spark.createDataFrame(good + bad, empty.schema)
    labels = labels_of(spark, [(i, 1, 0) for i in range(40)] + [(100 + i, 0, 0) for i in range(10)] + [(5, None, None), (None, 1, 0)])
    model = quality.fit(d, labels)
    kept = {r["doc_id"] for r in quality.keep_quality(d, model).collect()}
    assert kept == set(range(60))
    # the ratio of a document by brute force over its trigrams
    t = good[0][1].encode()
    h = [((t[i] | t[i + 1] << 8 | t[i + 2] << 16) * 0x9E3779B1 % (1 << 32)) >> 18 for i in range(len(t) - 2)]
    ratio = sum(int(model.weights[x]) for x in h) / len(h) / quality.SCALE
    got = quality.score_quality(d.filter("doc_id = 0"), model).first()["log_ratio"]
    assert got == pytest.approx(ratio)
    assert quality.score_quality(empty, quality.fit(empty, labels.limit(0))).count() == 0


def test_quality_counts_and_threshold_use_every_label(spark, empty):
    # more labelled rows than the 20,000 that an earlier form drew; those it left out decide
    texts = spark.range(24_000).select(F.col("id").alias("doc_id"), F.concat(F.lit("plain words "), F.col("id").cast("string")).alias("text"), F.lit("en").alias("lang"), F.lit("s").alias("source"), F.lit(0).alias("n_chars"))
    labels = texts.select("doc_id", F.lit(1).alias("quality"), F.lit(0).alias("toxic"))
    model, apart = quality.fit(texts, labels), quality.fit(texts, labels, broadcast_ids=0)
    assert not model.weights.any()  # every document is trusted, so both multinomials are the same
    assert (apart.weights == model.weights).all() and apart.threshold == model.threshold


def test_quality_threshold_over_a_table(spark):
    rng = np.random.default_rng(4)
    for n, spare in ((1, 0.002), (40, 0.05), (3000, 0.002), (3000, 0.02)):
        ratio, good = np.round(rng.normal(0, 1, n), 3), rng.integers(0, 2, n)
        ratio = ratio + good * 0.7
        rows = [(float(r), int(((ratio == r) & (good == 1)).sum()), int(((ratio == r) & (good != 1)).sum())) for r in np.unique(ratio)]
        got = quality.calibrate_table(spark.createDataFrame(rows, "ratio double, good long, bad long"), spare)
        assert got == quality.calibrate(ratio, good, spare)
    assert quality.calibrate_table(spark.createDataFrame([(0.5, 0, 3)], "ratio double, good long, bad long")) == -np.inf


# --- language ----------------------------------------------------------------------------------------------------------


def test_language(spark, docs, empty):
    a, b = ["the of and to in"[i:] + " thing with " + prose(20, i) for i in range(8)], ["der die und ich zu"[i:] + " nicht über " + prose(20, i)[::-1] for i in range(8)]
    rows = [(i, t, "en", "s", 0, "") for i, t in enumerate(a * 5)] + [(100 + i, t, "de", "s", 0, "") for i, t in enumerate(b * 5)]
    model = langid.fit(spark.createDataFrame(rows, empty.schema))
    got = {r["doc_id"]: r for r in langid.identify(spark.createDataFrame(rows, empty.schema), model, ["doc_id", "lang"]).collect()}
    assert sum(r["lang"] == r["lang_pred"] for r in got.values()) >= 78
    edge = {r["doc_id"]: r for r in langid.identify(docs, model, ["doc_id"]).collect()}
    for i in (0, 1, 2):
        assert (edge[i]["lang_pred"], edge[i]["score"], edge[i]["rejected"]) == ("und", 0.0, True)
    assert edge[12]["lang_pred"] in ("en", "de") and 0 <= edge[12]["score"] <= 1
    none = langid.fit(empty)
    assert {r["lang_pred"] for r in langid.identify(docs, none, ["doc_id"]).collect()} == {"und"}
    assert langid.identify(empty, model, ["doc_id"]).count() == 0


# --- toxicity ----------------------------------------------------------------------------------------------------------


def test_toxicity_learns_words(spark, docs, empty):
    rows, labels = [], []
    for i in range(400):
        t = prose(60, 1000 + i)
        if i % 4 == 0:
            t += " vilebad " + prose(10, i) if i % 8 else " Nastyword, " + prose(10, i)
        rows.append((i, t, "en", "s", 0, ""))
        labels.append((i, 1, int(i % 4 == 0)))
    d = spark.createDataFrame(rows, empty.schema)
    model = toxicity.fit(d.filter("doc_id < 300"), labels_of(spark, labels))
    got = toxicity.score_toxicity(d.filter("doc_id >= 300"), model, ["doc_id"]).collect()
    assert sum(r["predicted"] == int(r["doc_id"] % 4 == 0) for r in got) >= 95
    edge = toxicity.score_toxicity(docs, model, ["doc_id"]).collect()
    assert all(0 <= r["score"] <= 1 for r in edge) and len(edge) == docs.count()
    blank = {round(r["score"], 12) for r in edge if r["doc_id"] in (0, 1, 2)}
    assert len(blank) == 1
    none = toxicity.fit(empty, labels_of(spark, []))
    assert {r["score"] for r in toxicity.score_toxicity(docs, none, ["doc_id"]).collect()} == {0.0}


def test_toxicity_scores_equal_plain_convolution(spark):
    """The folded scorer against filters run word by word, on texts of 0 to 60 words."""
    rng = np.random.default_rng(3)
    f = lambda *shape: rng.standard_normal(shape).astype(np.float32)
    emb = f(toxicity.PAD + 1, toxicity.DIM) * 0.3
    conv = [[f(toxicity.DIM, toxicity.FILTERS) for _ in range(w)] for w in toxicity.WIDTHS]
    bias, out = [f(toxicity.FILTERS) for _ in toxicity.WIDTHS], [f(toxicity.FILTERS) for _ in toxicity.WIDTHS]
    model = toxicity.ToxicityModel(emb, conv, bias, out, 0.25, None, np.zeros(1), 0.0).fold()
    texts = ["", "word", prose(2, 1), prose(3, 2), prose(60, 3)]
    (block,) = blocks(pa.array(texts), separators=toxicity.NOT_ALNUM)
    got, ids = model.raw(block), toxicity.word_ids(block)
    for i in range(len(texts)):
        v = [emb[row].sum(axis=0) for row in ids[block.offsets[i] : block.offsets[i + 1]]]
        z = 0.25
        for w, width in enumerate(toxicity.WIDTHS):
            for k in range(toxicity.FILTERS):
                tops = [sum(float(v[a + j] @ conv[w][j][:, k]) for j in range(width) if a + j < len(v)) for a in range(len(v))]
                z += max(0.0, max(tops, default=0.0) + float(bias[w][k])) * float(out[w][k])
        assert got[i] == pytest.approx(z, rel=1e-4, abs=1e-4)


def test_held_out_rows_of_the_given_tables(spark):
    """op5 and op9 on rows that they did not learn from."""
    from partfuse.llm.queries import QUERIES

    d = "/root/testdata/sf0.1"
    docs = table(spark, d, "documents").select("doc_id", "lang")
    got = QUERIES["op5_language_id"](spark, d).filter("held_out").join(docs, "doc_id").filter("lang_pred <> 'und'")
    right, n = got.agg(F.avg((F.col("lang") == F.col("lang_pred")).cast("int")), F.count("*")).first()
    assert n > 1500 and right > 0.98
    labels = table(spark, d, "labels").select("doc_id", "toxic")
    rows = QUERIES["op9_toxicity"](spark, d).filter("held_out").join(labels, "doc_id").collect()
    truth, said = np.array([r["toxic"] for r in rows]), np.array([r["predicted"] for r in rows])
    assert len(rows) > 600 and (truth == said).mean() > 0.97
    assert said[truth == 1].mean() > 0.85 and said[truth == 0].mean() < 0.02


def test_samples_are_bounded_and_never_empty(spark):
    from partfuse.llm.common import bounded_sample

    for n in range(8):
        one = spark.range(200).select(F.lit(n).alias("doc_id"), F.col("id").alias("x"))
        assert bounded_sample(one, "doc_id", 50).count() == 50
    many = spark.range(5000).withColumnRenamed("id", "doc_id")
    a, b = (sorted(r[0] for r in bounded_sample(many.repartition(k), "doc_id", 300).collect()) for k in (1, 7))
    assert a == b and len(a) == 300 and bounded_sample(many, "doc_id", 10_000).count() == 5000


# --- near-duplicates ---------------------------------------------------------------------------------------------------


def brute_components(rows, words, percent):
    sets = {}
    for i, t in rows:
        w = WORD.findall((t or "").lower())
        own = {tuple(w[j : j + words]) for j in range(len(w) - words + 1)} or ({tuple(w)} if w else set())
        sets[i] = sets.get(i, set()) | own
    parent = {i: i for i in sets}

    def root(i):
        while parent[i] != i:
            i = parent[i]
        return i

    ids = sorted(sets)
    for x, i in enumerate(ids):
        for j in ids[x + 1 :]:
            if sets[i] and sets[j] and 100 * len(sets[i] & sets[j]) >= percent * len(sets[i] | sets[j]):
                a, b = sorted((root(i), root(j)))
                parent[b] = a
    return {i: (len(sets[i]), root(i)) for i in ids}


def near_rows():
    rows = [(i, t) for i, t in enumerate(TEXTS)]
    base = prose(120, 77).split()
    for i in range(60):  # a group of near copies with changes of several sizes
        r = np.random.default_rng(i)
        w = list(base)
        for _ in range(int(r.integers(0, 7))):
            w[int(r.integers(0, len(w)))] = f"n{r.integers(0, 9)}"
        rows.append((100 + i, " ".join(w)))
    passage = prose(60, 5)
    rows += [(200 + i, passage + " " + prose(40, 900 + i)) for i in range(20)]  # a shared passage, but different texts
    rows += [(300 + i, prose(50, 1)) for i in range(10)]
    rows += [(400, "a b c d e f"), (401, "a b c d e g"), (402, "A B c d e f"), (403, "a b"), (404, "A  b")]
    return rows


def test_near_duplicates_equal_brute_force(spark, monkeypatch):
    monkeypatch.setattr(neardup, "GROUP_DOCS", 7)  # groups are split into parts here
    rows = near_rows()
    d = spark.createDataFrame(rows, "doc_id long, text string")
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in neardup.near_duplicates(d, words=4).collect()}
    assert got == brute_components(rows, 4, 80)


def test_near_pair_in_buckets_of_a_shared_passage(spark):
    """The centres of the pair's buckets hold only the common passage and reject both."""
    word = lambda kind, i, n: [f"{kind}{i}x{j}" for j in range(n)]
    passage = word("p", 0, 200)
    rows = [(i, " ".join(passage + word("own", i, 300))) for i in range(2000)]
    rows += [(i, " ".join(passage + word("own", i, 22))) for i in (50072, 50073)]
    d = spark.createDataFrame(rows, "doc_id long, text string")
    want = {i: min(i, 50072) for i, _ in rows}
    for size in (neardup.GROUP_DOCS, 5):  # whole buckets, and buckets in parts
        with pytest.MonkeyPatch.context() as m:
            m.setattr(neardup, "GROUP_DOCS", size)
            assert {r["doc_id"]: r["component_id"] for r in neardup.near_duplicates(d).collect()} == want


def test_near_duplicate_edges(spark, docs, empty):
    out = neardup.near_duplicates(docs).collect()
    assert len(out) == docs.count()
    by = {r["doc_id"]: r for r in out}
    assert all(by[i]["kept"] and by[i]["n_shingles"] == 0 for i in (0, 1, 2))
    assert by[6]["component_id"] == 5 and not by[6]["kept"]
    kept = neardup.keep_first(docs)
    assert kept.columns == docs.columns and sorted(r["doc_id"] for r in kept.collect()).count(5) == 1
    assert neardup.near_duplicates(empty).count() == 0 and neardup.keep_first(empty).count() == 0


def test_components_of_a_chain(spark):
    n = 40
    edges = spark.createDataFrame([(i, i + 1) for i in range(n)] + [(100, 101), (101, 100), (7, 7)], "a long, b long")
    got = dict(connected_components(edges).collect())
    assert got == {i: 0 for i in range(1, n + 1)} | {101: 100}
    assert connected_components(edges.limit(0)).count() == 0


def test_components_in_one_task_equal_rounds(spark):
    rnd = random.Random(2)
    pairs = [(rnd.randrange(300), rnd.randrange(300)) for _ in range(220)]
    for kind, rows in (("long", pairs), ("string", [(f"é{a}", f"é{b}" if b % 7 else "z") for a, b in pairs])):
        edges = spark.createDataFrame(rows, f"a {kind}, b {kind}").repartition(5)
        one, rounds = (sorted(map(tuple, connected_components(edges, task_edges=n).collect())) for n in (1000, 0))
        assert one == rounds and one
    written = connected_components(edges, task_edges=1000)
    assert written.inputFiles() and connected_components(edges.limit(0), task_edges=0).count() == 0


# --- decontamination ---------------------------------------------------------------------------------------------------


def brute_leaks(docs, items):
    norm = lambda t: re.findall(r"[^\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]+", (t or "").lower())
    out = set()
    for j, t in items:
        w = norm(t)
        k = min(5, len(w))
        want = {tuple(w[x : x + k]) for x in range(len(w) - k + 1)} if w else set()
        for i, d in docs:
            v = norm(d)
            have = {tuple(v[x : x + k]) for x in range(len(v) - k + 1)}
            if want and len(want & have) >= 0.8 * len(want):
                out.add((i, j, len(want & have), len(want)))
    return out


def test_decontamination_equals_brute_force(spark, docs, empty):
    items = [(0, prose(30, 700)), (1, prose(15, 701)), (2, "three short words"), (3, None), (4, ""), (5, prose(30, 700)), (6, prose(50, 702))]
    rows = [(i, t) for i, t in enumerate(TEXTS)]
    rows += [(20, prose(9000, 8) + " " + prose(30, 700).upper() + "! " + prose(9000, 9)), (21, prose(20, 10) + ", " + prose(15, 701) + "."), (22, "x Three, short; WORDS y"), (23, prose(27, 700)), (24, " ".join(prose(50, 702).split()[:45])), (25, " ".join(prose(50, 702).split()[:20]))]
    d = spark.createDataFrame(rows, "doc_id long, text string")
    it = spark.createDataFrame(items, "item_id long, text string")
    got = {tuple(r[:4]) for r in decontam.find_leaks(d, it).collect()}
    assert got == brute_leaks(rows, items) and {g[0] for g in got} >= {20, 21, 22, 24}
    assert {r["doc_id"] for r in decontam.drop_leaks(d, it).collect()} == {i for i, _ in rows} - {g[0] for g in got}
    assert decontam.find_leaks(empty, it).count() == 0 and decontam.find_leaks(docs, it.limit(0)).count() == 0
    assert decontam.drop_leaks(docs, it).columns == docs.columns


@pytest.mark.parametrize("m", [1, 2, 3, 7, 8, 12])
def test_decontamination_recall_by_item_length(spark, m):
    """Items of m shingles in long documents: short ones are all found, longer ones but for 0.22^m."""
    docs, items, want = [], [], set()
    for i in range(60):
        item = prose(4 + m, 40_000 + 100 * m + i)
        docs.append((i, prose(300, 50_000 + i) + " " + item + " " + prose(300, 60_000 + i)))
        items.append((i, item))
        want.add((i, i))
    d, it = spark.createDataFrame(docs, "item_id long, text string"), spark.createDataFrame(items, "item_id long, text string")
    found = decontam.find_leaks(d, it, "item_id")
    assert found.columns[:2] == ["doc_item_id", "item_id"]
    got = {(r["doc_item_id"], r["item_id"]) for r in found.collect()}
    assert want <= got and len(got) <= 62


# --- licenses ----------------------------------------------------------------------------------------------------------


def test_license_spans(spark, docs, empty):
    t = prose(50, 11) + "\nReleased under the MIT License.\n" + prose(20, 12) + " LICENSED  under the Apache (changed) License, Version 2.0 é"
    d = docs.unionByName(spark.createDataFrame([(50, t, "en", "s", 0, ""), (51, "Released under the MIT License. x Released under the MIT License", "en", "s", 0, "")], docs.schema))
    got = {(r["doc_id"], r["template"], r["span_begin"]): r for r in licenses.scan_licenses(d).collect()}
    at = t.index("Released")
    assert t[at : got[50, "mit", at]["span_end"]] == "Released under the MIT License"
    apache = got[50, "apache-2.0", t.index("LICENSED")]
    assert apache["coverage"] == 1.0 and t[apache["span_begin"] : apache["span_end"]].endswith("2.0")
    assert len([k for k in got if k[0] == 51]) == 2 and {k[0] for k in got} == {50, 51}
    assert licenses.scan_licenses(empty).count() == 0 and licenses.scan_licenses(d, {}).count() == 0
    assert licenses.scan_licenses(d, {"none": None, "blank": " "}).count() == 0
    one = licenses.scan_licenses(spark.createDataFrame([(1, "the word Copyleft here")], "template long, text string"), {"word": "copyleft", "two": "mit license"}, "template")
    assert [(r["doc_template"], r["template"]) for r in one.collect()] == [(1, "word")]


def brute_matches(doc, template):
    """Most words of the template that match in order within the band, over all diagonals."""
    best = 0
    for diagonal in range(-len(template), len(doc)):
        row = [0] * (2 * licenses.BAND + 2)
        for t, w in enumerate(template):
            now = [0] * len(row)
            for k in range(len(row) - 1):
                d = diagonal - licenses.BAND + k + t
                hit = row[k] + 1 if 0 <= d < len(doc) and doc[d] == w else 0
                now[k] = max(row[k + 1], now[k - 1] if k else 0, hit)
            row = now
        best = max(best, *row)
    return best


def test_license_scan_equals_brute_force(spark):
    """Templates short and long with words changed, dropped and added: found where the coverage is reached and a run is left."""
    templates = {f"t{i}": prose(n, 80_000 + i) for i, n in enumerate((2, 4, 5, 7, 9, 12, 20, 40))}
    rows, rng = [], np.random.default_rng(5)
    for i in range(160):
        w = templates[f"t{i % 8}"].split()
        for _ in range(int(rng.integers(0, max(2, len(w) // 4)))):
            at = int(rng.integers(0, len(w)))
            w[at : at + 1] = [[], ["changed"], [w[at], "added"]][int(rng.integers(0, 3))]
        rows.append((i, " ".join(["before"] * int(rng.integers(0, 9)) + w + ["after"] * int(rng.integers(0, 9)))))
    rows.append((900, "left Released under an MIT License right"))
    d = spark.createDataFrame(rows, "doc_id long, text string")
    got = {(r["doc_id"], r["template"]): r["matched_words"] for r in licenses.scan_licenses(d, templates).collect()}
    for i, t in rows:
        doc = t.lower().split()
        for name, text in templates.items():
            template = text.lower().split()
            best = brute_matches(doc, template)
            if best < licenses.COVERAGE * len(template):
                assert (i, name) not in got
                continue
            run = licenses.GRAM + licenses.WINDOW - 1 if len(template) >= licenses.SHORT else min(licenses.SHORT_GRAM, len(template))
            grams = {tuple(template[j : j + run]) for j in range(len(template) - run + 1)}
            if grams & {tuple(doc[j : j + run]) for j in range(len(doc) - run + 1)}:
                assert got.get((i, name), 0) == best, (t, text)
    assert [r["template"] for r in licenses.scan_licenses(d.filter("doc_id = 900")).collect()] == ["mit"]
    # whole texts with a few changes
    long = [(i, "x " + t.replace("software", "program", 2) + " y") for i, t in enumerate(licenses.TEMPLATES.values())]
    found = {(r["doc_id"], r["template"]) for r in licenses.scan_licenses(spark.createDataFrame(long, "doc_id long, text string")).collect()}
    assert {(i, n) for i, n in enumerate(licenses.TEMPLATES)} <= found




# --- WARC --------------------------------------------------------------------------------------------------------------


def test_warc_round_trip(spark):
    import base64
    import hashlib

    rows = [(5, "http://a/", "x"), (3, "http://b/\nq", "x"), (7, None, None), (8, "u", ""), (9, "u", "é\r\n\r\nWARC/1.1\r\n\r\nb"), (1, "u", "y" * 100_000), (5, "http://a/", "x")]
    pages = spark.createDataFrame([(*r, "clash") for r in rows], "page_id long, url string, html string, record_type string")
    got = sorted(tuple(r[:5]) for r in warc.round_trip(pages).collect() for r in [tuple("" if v is None else v for v in r)])
    want = []
    for i, _, h in rows:
        data = (h or "").encode()
        first = min(j for j, _, g in rows if (g or "") == (h or ""))
        want.append((i, len(data), base64.b32encode(hashlib.sha1(data).digest()).decode(), "response" if first == i else "revisit", "" if first == i else first))
    assert got == sorted(want)
    # rows that share an id are captures of their own
    shared = spark.createDataFrame([(5, "u", "x"), (5, "v", "yyyy"), (4, "w", "x"), (None, "n", "yyyy")], "page_id long, url string, html string")
    got = {(r["page_id"], r["target"]): (r["payload_bytes"], r["record_type"], r["refers_to"]) for r in warc.round_trip(shared).collect()}
    assert got == {(5, "u"): (1, "revisit", 4), (5, "v"): (4, "response", None), (4, "w"): (1, "response", None), (None, "n"): (4, "revisit", 5)}
    small = {r["page_id"]: r for r in warc.round_trip(pages, min_revisit=2).collect()}
    assert small[5]["record_type"] == "response" and small[8]["record_type"] == "response"
    assert warc.round_trip(pages.limit(0)).count() == 0


def test_warc_payload_and_transactions(spark):
    from partfuse.llm.common import shared_folder

    pages = spark.createDataFrame([(1, "http://a/", "héllo"), (2, "http://a/", "héllo")], "page_id long, url string, html string")
    path = shared_folder(spark, "warc-test")
    warc.write_archives(pages, path)
    records = warc.read_records(spark, path, with_payload=True)
    assert records.count() == 6
    nested = {r["response"]["page"]: r for r in warc.captures(records).collect()}
    assert nested["1"]["response"]["payload"].decode() == "héllo" and nested["2"]["response"]["payload"] is None
    assert nested["2"]["request"]["target"] == "http://a/" and nested["2"]["metadata"]["payload_bytes"] == 6
    assert nested["2"]["response"]["refers_to_page"] == "1" and nested["2"]["response"]["refers_to_target"] == "http://a/"
    with pytest.raises(ValueError):
        list(warc.parse(b"WARC/1.1\r\nContent-Length: 5\r\n\r\nab"))


def test_warc_members_and_sizes(spark, tmp_path):
    import gzip
    import io
    import zlib

    from partfuse.llm.common import shared_folder

    noise = np.random.default_rng(1).integers(1, 0x7F, 60_000, dtype=np.uint8).tobytes().decode()
    rows = [(i, f"http://a/{i}", noise[: 3000 * (i % 7)] + str(i) + "\0" * (i % 5) * 40) for i in range(120)] + [(500, "big", noise * 20)]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string").coalesce(2)
    path = shared_folder(spark, "warc-test")
    warc.write_archives(pages, path, archive_bytes=100_000)
    files = [bytes(r["content"]) for r in spark.read.format("binaryFile").load(path).collect()]
    assert sum(len(f) > 120_000 for f in files) == 1  # the large capture has an archive of its own
    records = 0
    for data in files:  # every member is a record, or empty
        while data:
            d = zlib.decompressobj(31)
            text, data = d.decompress(data), d.unused_data
            assert d.eof and (not text or len(list(warc.parse(text))) == 1)
            records += bool(text)
    assert records == 3 * len(rows)
    got = {r["page"]: bytes(r["payload"]).decode() for r in warc.read_records(spark, path, with_payload=True).filter("type = 'response'").collect()}
    assert got == {str(i): t for i, _, t in rows}
    # other makers: one member for a whole archive, and plain files
    whole = b"".join(gzip.GzipFile(fileobj=io.BytesIO(f)).read() for f in files)
    (tmp_path / "in").mkdir()
    (tmp_path / "in/a.warc.gz").write_bytes(gzip.compress(whole))
    (tmp_path / "in/b.warc").write_bytes(whole)
    assert warc.read_records(spark, f"file://{tmp_path}/in").count() == 6 * len(rows)


# --- URLs --------------------------------------------------------------------------------------------------------------


def brute_url(url):
    if url is None or "://" not in url:
        return "", ""
    rest = url.split("://", 1)[1]
    m = re.match(r"([^/?#]*)([^?#]*)", rest, re.S)
    return "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in m[1]), m[2]


def brute_witten_bell(good, text):
    """Log probability of a string under the interpolated model of the given strings."""
    counts = [Counter() for _ in range(urls.ORDER + 1)]
    for s in good:
        p = urls.START * urls.ORDER + s + urls.STOP
        for i in range(urls.ORDER, len(p)):
            for k in range(urls.ORDER + 1):
                counts[k][p[i - k : i], p[i]] += 1
    p, out = urls.START * urls.ORDER + text + urls.STOP, 0.0
    for i in range(urls.ORDER, len(p)):
        prob = 1 / urls.ALPHABET
        for k in range(urls.ORDER + 1):
            ctx = p[i - k : i]
            n = sum(v for (c, _), v in counts[k].items() if c == ctx)
            kinds = sum(1 for (c, _) in counts[k] if c == ctx)
            if n:
                prob = (counts[k][ctx, p[i]] + kinds * prob) / (n + kinds)
        out += math.log(prob)
    return out


def test_url_filter(spark):
    made = [f"https://a{i}.example.org/en/2{i}" for i in range(6)] + [f"http://B{i}.shop.com/de/{i}" for i in range(6)] + ["https://example.org/es/1", "http://x.example.org/en/12?q#f", "http://c.com/fr/", "http://d.net/en/5", "http://shop.com/it", "http://e.net", None, "", "no scheme", "a://b://c/d", "http://org/", "http://borg/fr/", "http://E.ORG?x"]
    pages = spark.createDataFrame([(i, u, "clash") for i, u in enumerate([*made, made[0]])], "page_id long, url string, host string")
    kept = urls.judge(pages, URL_RULES, ["page_id", "host"])
    assert kept.columns[:2] == ["page_id", "kept_host"] and {r["kept_host"] for r in kept.collect()} == {"clash"}
    out = urls.judge(pages, URL_RULES, ["page_id"]).collect()
    assert len(out) == len(made) + 1
    by, rules = {r["page_id"]: r for r in out}, {}
    for i, u in enumerate(made):
        host, path = brute_url(u)
        assert (by[i]["host"], by[i]["path"]) == (host, path)
        fit = [(h + p, v) for h, p, v in URL_RULES if (host == h or host.endswith("." + h)) and path.startswith(p)]
        best = max(fit, key=lambda x: len(x[0]), default=(None, None))
        assert by[i]["rule"] == best[0]
        if best[1]:
            assert by[i]["verdict"] == best[1]
            rules.setdefault(best[1], set()).add(host + path)
    for i in (15, 16):
        s = by[i]["host"] + by[i]["path"]
        want = (brute_witten_bell(rules["allow"], s) - brute_witten_bell(rules["block"], s)) / (len(s) + 1)
        assert by[i]["log_ratio"] == pytest.approx(want, abs=1e-5)
    assert urls.judge(pages.limit(0), URL_RULES, ["page_id"]).count() == 0


def test_language_learns_from_all_rows(spark, empty):
    """A mark that few rows hold is learned wherever those rows are; how rows are dealt changes nothing."""
    rows = [(i, prose(12, i) + (" der die ist" if i % 2 else " the of and"), "de" if i % 2 else "en", "s", 0, "") for i in range(300)]
    rows += [(1000 + i, "quizzaxe wombuxi " * 3, "xx", "s", 0, "") for i in range(4)]
    d = spark.createDataFrame(rows, empty.schema)
    a, b = langid.fit(d, shard_ids=40), langid.fit(d.repartition(5), shard_ids=40)
    assert (a.table == b.table).all() and (a.temperature, a.reject_below) == (b.temperature, b.reject_below) and a.languages == ["de", "en", "xx"]
    got = langid.identify(d, a, ["doc_id", "lang"]).collect()
    assert sum(r["lang"] == r["lang_pred"] for r in got) >= 290 and sum(r["lang_pred"] == "xx" for r in got) >= 3


def test_no_model_of_the_pipeline_learns_from_a_sample():
    import inspect

    assert not any("bounded_sample" in inspect.getsource(m) for m in (quality, langid, mixing))


# --- mixing ------------------------------------------------------------------------------------------------------------


def test_mixing_meets_targets(spark, docs, empty):
    rows, labels = [], []
    for i in range(300):
        kind = ("clean", "poor", "toxic")[0 if i % 10 < 6 else 1 if i % 10 < 8 else 2]
        t = prose(80, 2000 + i) + "."
        t = {"clean": t, "poor": t.upper() + "!!!" + " |" * 30, "toxic": t + " vilebad nastyword"}[kind]
        rows.append((i, t, "en", "s", 0, ""))
        labels.append((i, int(kind != "poor"), int(kind == "toxic")))
    d = spark.createDataFrame(rows, empty.schema)
    lab = labels_of(spark, labels)
    targets = {"clean": 0.8, "poor": 0.12, "toxic": 0.08}
    model, _ = mixing.fit(d, lab, targets=targets)
    assert np.abs(np.array(model.totals) - model.targets).max() <= 1e-3 * sum(model.targets)
    out = mixing.document_rates(d, lab, targets=targets).collect()
    assert all(r["rate"] >= 0 and abs(r["p_toxic"] + r["p_poor"] + r["p_clean"] - 1) < 1e-9 for r in out)
    total = sum(r["n_tokens"] * r["rate"] * r["p_toxic"] for r in out)
    assert total == pytest.approx(model.targets[model.domains.index("toxic")], rel=0.02)
    assert {r["n_tokens"] for r in mixing.document_rates(docs, lab).filter("doc_id in (0, 1, 2)").collect()} == {0}
    mixed = mixing.mix(docs, labels_of(spark, []))
    assert mixed.columns == [*docs.columns, "mix_rate", "mix_copies"]
    assert mixing.document_rates(empty, lab).count() == 0


def test_mixing_measures_odd_texts_like_plain_python(spark, empty):
    texts = [None, "", "|||", "A", "-^&&[x]\\y\x00z", "ÄÖ Ünï #1 AB", "\U0001d49cB!! b\tb", "\x7fx\x80y", " lead and trail ", "ab Ab aB <AB> $*%&|" * 3]
    d = spark.createDataFrame([(i, t, "en", "s", 0, "") for i, t in enumerate(texts)], empty.schema)
    got = {r["doc_id"]: r for r in mixing.measured(d, "text", ["doc_id"]).collect()}
    for i, t in enumerate(texts):
        words, size = re.split(r"[\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]+", (t or "").lower()), max(1, len(t or ""))
        assert (got[i]["tokens"], len(got[i]["buckets"])) == (sum(map(bool, words)), len(words)), t
        assert got[i]["symbols"] == pytest.approx(math.sqrt(len(re.findall(r"[#*$%&|<>!]", t or "")) / size))
        assert got[i]["capitals"] == pytest.approx(math.sqrt(len(re.findall("[A-Z]", t or "")) / size))
        assert got[i]["fresh_words"] == pytest.approx(len(set(words)) / len(words))


def test_mixing_makes_vectors_once_and_sums_words_once_less_than_domains(spark, empty, monkeypatch):
    """The passes of the regression read stored vectors; scoring makes no list of matches and no sum for the last domain."""
    from pyspark.ml.classification import LogisticRegression

    seen, fit = [], LogisticRegression.fit
    monkeypatch.setattr(LogisticRegression, "fit", lambda self, rows: (seen.append(rows), fit(self, rows))[1])
    d = spark.createDataFrame([(i, prose(20, i) + (" bad" if i % 2 else ""), "en", "s", 0, "") for i in range(40)], empty.schema)
    model = mixing.train(d, labels_of(spark, [(i, 1 - i % 2, 0) for i in range(40)]), "doc_id", "text")
    plan = seen[0]._jdf.queryExecution().optimizedPlan().toString()
    assert "UDF" not in plan and "split(" not in plan and seen[0].count() == 40
    plan = model.posteriors(d, "text", ["doc_id"])._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("aggregate(buckets") == len(model.domains) - 1 and "regexp_extract_all" not in plan
    assert all(isinstance(x, float) for x in model.intercepts) and len(model.word_weights) == len(model.domains)


def test_mixing_deals_texts_out_once_for_more_labels_than_are_broadcast(spark, empty, monkeypatch):
    """The same model by a join of both tables, with ids that repeat or are null, in one shuffle and one sort of the texts."""
    plans, keep = [], mixing.materialise
    monkeypatch.setattr(mixing, "materialise", lambda df, purpose: (plans.append(df._jdf.queryExecution().executedPlan().toString()), keep(df, purpose))[1])
    texts = [(i % 35, prose(20, i) + (" bad" if i % 35 % 2 else ""), "en", "s", 0, "") for i in range(40)] + [(None, "nobody's bad words", "en", "s", 0, "")]
    d, lab = spark.createDataFrame(texts, empty.schema), labels_of(spark, [(i, 1 - i % 2, 0) for i in range(30)] + [(3, 1, 1), (900, 1, 0)])
    a = mixing.train(d, lab, "doc_id", "text")
    monkeypatch.setattr(mixing, "BROADCAST_IDS", 0)
    b = mixing.train(d, lab, "doc_id", "text")
    assert np.allclose(a.word_weights, b.word_weights, atol=1e-6) and np.allclose(a.intercepts, b.intercepts, atol=1e-6)
    by_join = next(p for p in reversed(plans) if "Join" in p)
    assert "SortMergeJoin" not in by_join and by_join.count("REPARTITION_BY_NUM") == 2  # the texts and the labels
    assert all(len(re.findall(r"[-+ ] Sort \[", p)) <= 1 for p in plans)


# --- language model ----------------------------------------------------------------------------------------------------


def brute_katz(docs, order):
    """Scores by plain dictionaries; docs is (id, text, held)."""
    end = "\x00end"
    seqs = {i: [*WORD.findall("".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in t or "")), end] for i, t, _ in docs}
    grams = [None] + [Counter() for _ in range(order)]
    for i, _, held in docs:
        if not held:
            s = [end] * (order - 1) + seqs[i]
            for x in range(order - 1, len(s)):
                for k in range(1, order + 1):
                    grams[k][tuple(s[x - k + 1 : x + 1])] += 1
    factor = {k: katz.discounts([sum(1 for v in grams[k].values() if v == r) for r in range(1, katz.DISCOUNTED + 2)]) for k in range(1, order + 1)}
    d = lambda k, n: n * (factor[k][n] if n <= katz.DISCOUNTED else 1.0)
    total = sum(grams[1].values())
    left = 1 - sum(d(1, n) for n in grams[1].values()) / total
    room = total if left > 0 else total + 1
    unknown = left if left > 0 else 1 / room
    context = [None] + [{} for _ in range(order)]
    for k in range(2, order + 1):
        for g, n in grams[k].items():
            context[k].setdefault(g[:-1], []).append((g[-1], n))

    def p(h, w, k):
        if k == 1:
            n = grams[1][(w,)]
            return d(1, n) / room if n else unknown
        h = h[-(k - 1) :]
        seen = context[k].get(h)
        if not seen:
            return p(h[1:], w, k - 1)
        size, mass = sum(n for _, n in seen), sum(d(k, n) for _, n in seen)
        if mass >= size * (1 - 1e-12):
            size += 1
        n = grams[k][(*h, w)]
        if n:
            return d(k, n) / size
        return (1 - mass / size) / (1 - sum(p(h[1:], v, k - 1) for v, _ in seen)) * p(h[1:], w, k - 1)

    out = {}
    for i, s in seqs.items():
        full = [end] * (order - 1) + s
        out[i] = sum(math.log10(p(tuple(full[x - order + 1 : x]), full[x], order)) for x in range(order - 1, len(full)))
    vocabulary = [w for (w,) in grams[1]]
    sums = [sum(p(h, w, order) for w in vocabulary) + p(h, "\x00never", order) for h in list(context[order])[:5]] if order > 1 else []
    return out, total, grams[1], sums


#: Production sizes, and ones that give many chunks and buckets and deal out every context of more than six words.
KATZ_SIZES = [(2, {}), (3, {}), (3, {"chunk_tokens": 150, "bucket_tokens": 6}), (4, {"chunk_tokens": 400, "bucket_tokens": 40})]


def katz_rows():
    rows = [(i, t, zlib.crc32(str(i).encode()) % 10 == 0) for i, t in enumerate(TEXTS) if i != 8]
    return rows + [(20 + i, " ".join(np.random.default_rng(i).choice(VOCAB[:12], 40)), i % 7 == 0) for i in range(20)] + [(41, "", False), (42, VOCAB[0], True)]


@pytest.mark.parametrize(("order", "sizes"), KATZ_SIZES)
def test_katz_equals_brute_force(spark, order, sizes):
    rows = katz_rows()
    rows += [rows[-3]]  # a repeated row counts twice
    d = spark.createDataFrame([(*r, 7) for r in rows], "doc_id long, text string, held_out boolean, n_tokens long")
    want, total, uni, sums = brute_katz(rows, order)
    assert all(s == pytest.approx(1) for s in sums)
    texts = {i: t for i, t, _ in rows}
    got = katz.katz_scores(d, "doc_id", "text", "held_out", order, **sizes).collect()
    assert len(got) == len(rows)
    for r in got:
        assert r["score"] == pytest.approx(want[r["doc_id"]], rel=1e-9) and r["train_tokens"] == total
        words = [*WORD.findall((texts[r["doc_id"]] or "").lower().replace("É".lower(), "É")), "\x00end"]
        assert r["n_tokens"] == len(words)
        base = sum(math.log10((uni[(w,)] + 0.1) / (total + 0.1 * (len(uni) + 1))) for w in words)
        assert r["base_score"] == pytest.approx(base, rel=1e-9)
        assert r["n_known"] == sum(uni[(w,)] > 0 for w in words)
    assert katz.katz_scores(d.limit(0), "doc_id", "text", "held_out", order).count() == 0


def test_katz_scores_a_long_text_and_a_corpus_without_training_rows(spark):
    rows = [(0, prose(30000, 2), False), (1, prose(3000, 2), True), (2, None, True)]
    d = spark.createDataFrame(rows, "doc_id long, text string, held_out boolean")
    want = brute_katz(rows, 3)[0]
    assert {r["doc_id"]: r["score"] for r in katz.katz_scores(d, "doc_id", "text", "held_out", 3).collect()} == pytest.approx(want, rel=1e-9)
    none = katz.katz_scores(d.withColumn("held_out", F.lit(True)), "doc_id", "text", "held_out", 3).collect()
    assert {(r["score"], r["n_known"], r["train_tokens"]) for r in none} == {(0.0, 0, 0)}


def test_katz_tables_hold_counts_and_weights(spark):
    rows = [r for r in katz_rows() if r[0] >= 20]
    d = spark.createDataFrame(rows, "doc_id long, text string, held_out boolean")
    model = katz.fit(d, "doc_id", "text", "held_out", 3, chunk_tokens=300, bucket_tokens=20)
    _, _, uni, _ = brute_katz(rows, 3)
    name = {r["number"]: r["word"] for r in katz.words_of(model).collect()}
    hashed = {int(h.view(np.int64)): w for w, h in zip([w for (w,) in uni if w != "\x00end"], words_hash([w for (w,) in uni if w != "\x00end"]), strict=True)} | {int(katz.END.view(np.int64)): "\x00end"}
    spell = lambda numbers: tuple(hashed[name[x]] for x in numbers)
    grams = [None, uni, Counter(), Counter()]
    for _, t, held in rows:
        if not held:
            s = ["\x00end"] * 2 + WORD.findall(t) + ["\x00end"]
            for x in range(2, len(s)):
                for k in (2, 3):
                    grams[k][tuple(s[x - k + 1 : x + 1])] += 1
    s = model.smoothing
    assert {(hashed[r["word"]],): r["n"] for r in katz.words_of(model).collect()} == dict(uni)
    chance = {(): {w: float(s.unigram(np.array([n]))[0]) for (w,), n in uni.items()}}
    for k in (2, 3):
        stored = katz.ngrams_of(model, k).collect()
        assert {(*spell(r["context"]), *spell([r["word"]])): r["n"] for r in stored} == dict(grams[k]) and len(stored) == len(grams[k])
        assert all(r["discounted"] == pytest.approx(float(s.mass(k, np.array([r["n"]]))[0])) for r in stored)
        own = {spell(r["context"]): {} for r in stored}
        for r in stored:
            own[spell(r["context"])][spell([r["word"]])[0]] = r["discounted"]
        for r in katz.contexts_of(model, k).collect():
            h = spell(r["context"])
            assert r["total"] == sum(n for g, n in grams[k].items() if g[:-1] == h)
            p = {w: m / r["room"] for w, m in own[h].items()}
            below = chance[h[1:]]
            # the stored weight leaves exactly the room that all other words take by the order below
            assert sum(p.values()) + r["weight"] * (1 - sum(below[w] for w in p)) == pytest.approx(1)
            chance[h] = {w: p.get(w, r["weight"] * below[w]) for w in below}


def test_katz_query_backs_off_from_trigrams(spark):
    d = "/root/testdata/sf0.001"
    docs = table(spark, d, "documents").select("doc_id", "text", (fold(F.col("doc_id"), 10) == 0).alias("held_out"))
    scores = lambda df: {r["doc_id"]: r["score"] for r in df.collect()}
    got, want = scores(op4_katz_backoff(spark, d)), scores(katz.katz_scores(docs, "doc_id", "text", "held_out", 3))
    assert got == pytest.approx(want, rel=1e-9)
