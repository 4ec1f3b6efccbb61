"""Quality rules: a hashed n-gram log-likelihood ratio between a trusted target and the raw corpus.

Two multinomials over hashed byte trigrams (case kept) are counted: one over *all* documents, one over *all* trusted rows
(``labels.quality = 1``).  A document's verdict is its mean log ratio against a threshold calibrated on all labelled
rows.  Weights are rounded to integers, so a score never depends on how rows are dealt.

Defined results: a null text counts as empty; a text with fewer than three bytes has ratio 0 (kept by the ratio, though the base
rules reject it); a text of any length is read whole, in a block of its own if need be; a ratio equal to the threshold is kept, and of equal
cuts the lowest is taken; repeated rows each get a row, and a labelled id that repeats counts in the threshold once, with its least ratio;
a null id has no label; an empty table gives an empty result; without labels every ratio is 0.  ``keep_quality`` passes all columns on
whatever their names; ``score_quality`` reads id and text alone.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import by_block, drop_table, filter_texts, map_texts, materialise, per_doc_sum
from .textkernel import Block, blocks, mix

BUCKETS = 1 << 14
SCALE = 10_000
#: So many labelled ids at most are broadcast; more are joined by a shuffle of the texts.
BROADCAST_IDS = 1_000_000
#: Ratios are counted in cells of 1 / CELLS, so that the threshold is looked for cell by cell.
CELLS = 1000
MIN_WORDS, MAX_REPEAT_PERCENT = 50, 50

_SYMBOL = np.zeros(256, dtype=bool)
_SYMBOL[[ord(c) for c in "#*$%&|<>"]] = True
BASE = "n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, base_failed boolean"


def trigram_buckets(block: Block) -> tuple[np.ndarray, np.ndarray]:
    """Bucket of the trigram at each byte, and offsets of each document's own trigrams (those that stay inside it are first)."""
    b = block.buf.astype(np.uint32)
    n = max(0, len(b) - 2)
    h = (b[:n] | (b[1 : n + 1] << np.uint32(8)) | (b[2 : n + 2] << np.uint32(16))) * np.uint32(0x9E3779B1)
    return (h >> np.uint32(32 - BUCKETS.bit_length() + 1)).astype(np.int64), np.minimum(block.starts, n)


def _inside(block: Block, n: int) -> np.ndarray:
    """Marks the trigrams that cross no border between documents."""
    ok = np.ones(n, dtype=bool)
    for back in (1, 2):
        at = block.starts[1:-1] - back
        ok[at[(at >= 0) & (at < n)]] = False
    return ok


def base_rules(block: Block) -> dict[str, np.ndarray]:
    n, docs, starts = len(block.buf), block.docs, block.starts
    n_words = np.diff(block.offsets)
    lead = np.zeros(n + 1, dtype=np.int64)
    np.cumsum((block.buf & 0xC0) != 0x80, out=lead[1:])
    word_chars = per_doc_sum(lead[block.end] - lead[block.begin], block.offsets)
    n_symbols = per_doc_sum(_SYMBOL[block.buf], starts)

    cut = np.flatnonzero(block.buf == 10)
    begin = np.sort(np.concatenate([starts[:-1], cut + 1]))
    end = np.sort(np.concatenate([starts[1:], cut]))
    filled = np.searchsorted(block.begin, end) > np.searchsorted(block.begin, begin)
    begin, end = begin[filled], end[filled]
    owner = np.searchsorted(starts, begin, side="right") - 1
    n_dup_lines = np.bincount(owner[_again(mix(block.spans(begin, end) + owner.astype(np.uint64)))], minlength=docs)

    h, at = block.shingles(3)
    twice = _repeated(mix(h + block.doc[at].astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)))
    cover = np.zeros(len(block.hash) + 3, dtype=bool)
    for j in range(3):
        cover[at[twice] + j] = True
    n_repeat = per_doc_sum(cover[: len(block.hash)], block.offsets)
    failed = (n_words < MIN_WORDS) | (100 * n_repeat > MAX_REPEAT_PERCENT * n_words)
    return {"n_words": n_words, "word_chars": word_chars, "n_symbols": n_symbols, "n_dup_lines": n_dup_lines, "n_repeat_words": n_repeat, "base_failed": failed}


def _again(keys: np.ndarray) -> np.ndarray:
    """Positions whose key occurred at an earlier position."""
    order = np.argsort(keys, kind="stable")
    s = keys[order]
    return order[1:][s[1:] == s[:-1]]


def _repeated(keys: np.ndarray) -> np.ndarray:
    """Mask of keys that occur twice or more."""
    s = np.sort(keys)
    again = np.unique(s[1:][s[1:] == s[:-1]])
    if not len(again):
        return np.zeros(len(keys), dtype=bool)
    return again[np.minimum(np.searchsorted(again, keys), len(again) - 1)] == keys


class RatioModel:
    """Integer log ratios of BUCKETS buckets and the threshold of the mean."""

    def __init__(self, weights: np.ndarray, threshold: float = -np.inf):
        self.weights, self.threshold = weights, threshold

    def ratios(self, block: Block) -> np.ndarray:
        h, offsets = trigram_buckets(block)
        w = self.weights[h] * _inside(block, len(h))
        count = np.maximum(np.diff(block.starts) - 2, 0)
        return per_doc_sum(w, offsets) / np.maximum(count, 1) / SCALE

    def verdict(self, block: Block) -> dict[str, np.ndarray]:
        out = base_rules(block)
        ratio = self.ratios(block)
        return out | {"log_ratio": ratio, "kept": ~out["base_failed"] & (ratio >= self.threshold)}


def fit(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", broadcast_ids: int = BROADCAST_IDS) -> RatioModel:
    """Counts both multinomials in one scan of all documents, then calibrates the threshold on all labelled ones."""
    known = labels.filter(F.col("quality").isNotNull() & F.col(id_col).isNotNull()).groupBy(F.col(id_col).alias("__id")).agg(F.max("quality").cast("int").alias("__q"))
    small = known.count() <= broadcast_ids
    known = F.broadcast(known) if small else known.hint("merge")
    texts = docs.select(F.col(id_col).alias("__id"), F.col(text_col).alias("__text"))
    joined = texts.join(known, "__id", "left").select("__text", "__q", "__id")

    def count(batches):
        raw, target = np.zeros(BUCKETS, np.int64), np.zeros(BUCKETS, np.int64)
        for batch in batches:
            good = np.asarray(batch.column(1).fill_null(0)) == 1
            for b in blocks(batch.column(0), lower=False):
                h, _ = trigram_buckets(b)
                ok = _inside(b, len(h))
                raw += np.bincount(h[ok], minlength=BUCKETS)
                mine = ok & np.repeat(good[b.first : b.first + b.docs], np.diff(b.starts))[: len(h)]
                target += np.bincount(h[mine], minlength=BUCKETS)
        at = np.flatnonzero(raw)
        yield pa.RecordBatch.from_arrays([pa.array(at.astype(np.int32)), pa.array(raw[at]), pa.array(target[at])], names=["bucket", "raw", "target"])

    counted = joined.mapInArrow(count, "bucket int, raw long, target long").groupBy("bucket").agg(F.sum("raw").alias("raw"), F.sum("target").alias("target"))
    raw, target = np.zeros(BUCKETS), np.zeros(BUCKETS)
    for r in counted.collect():  # at most BUCKETS rows
        raw[r["bucket"]], target[r["bucket"]] = r["raw"], r["target"]
    if not target.sum():
        return RatioModel(np.zeros(BUCKETS, np.int64))
    p, q = (target + 0.5) / (target.sum() + 0.5 * BUCKETS), (raw + 0.5) / (raw.sum() + 0.5 * BUCKETS)
    model = RatioModel(np.round(np.log(p / q) * SCALE).astype(np.int64))
    ratios = lambda rows, keep: map_texts(rows, "__text", keep, "ratio double", lambda text: by_block(text, lambda b: {"ratio": model.ratios(b)}, lower=False))
    # beyond a broadcast only ids and ratios are dealt out, not the texts again
    scored = ratios(joined.filter(F.col("__q").isNotNull()), ["__id", "__q"]) if small else ratios(texts, ["__id"]).join(known, "__id")
    rows = scored.groupBy("__id").agg(F.max("__q").alias("__q"), F.min("ratio").alias("ratio"))
    table = materialise(rows.groupBy("ratio").agg(F.count_if(F.col("__q") == 1).alias("good"), F.count_if(F.col("__q") != 1).alias("bad")), "quality-ratios")
    model.threshold = calibrate_table(table)
    drop_table(table)
    return model


def calibrate_table(table: DataFrame, spare: float = 0.002) -> float:
    """calibrate over a table (ratio, good, bad) of any size: distinct ratios with the number of trusted and of other rows.

    Cells of the ratio are few, as weights are bounded; their running counts come first, then those of the ratios inside each cell.
    """
    celled = table.withColumn("cell", F.floor(F.col("ratio") * CELLS))
    before = Window.orderBy("cell").rowsBetween(Window.unboundedPreceding, -1)
    cells = celled.groupBy("cell").agg(F.sum("good").alias("cell_good"), F.sum("bad").alias("cell_bad"))
    n_good, n_bad = cells.agg(F.coalesce(F.sum("cell_good"), F.lit(0)), F.coalesce(F.sum("cell_bad"), F.lit(0))).first()
    if not n_good:
        return -np.inf
    begun = lambda name, w: F.coalesce(F.sum(name).over(w), F.lit(0))
    starts = cells.select("cell", begun("cell_good", before).alias("good_before"), begun("cell_bad", before).alias("bad_before"))
    inside = Window.partitionBy("cell").orderBy("ratio").rowsBetween(Window.unboundedPreceding, -1)
    # cuts lie at trusted ratios that have at most the spared number of trusted ones below them
    spared = int(spare * n_good)
    near = celled.join(F.broadcast(starts), "cell").filter(F.col("good_before") <= spared)
    cuts = near.select("ratio", "good", (F.col("good_before") + begun("good", inside)).alias("g"), (F.col("bad_before") + begun("bad", inside)).alias("b")).filter((F.col("good") > 0) & (F.col("g") <= spared))
    gain = F.col("b") / F.lit(float(max(1, n_bad))) - F.col("g") / F.lit(float(n_good))
    best = -cuts.agg(F.max(F.struct(gain.alias("gain"), (-F.col("ratio")).alias("low"))).alias("m")).first()["m"]["low"]
    below = table.filter((F.col("bad") > 0) & (F.col("ratio") < best)).agg(F.max("ratio")).first()[0]
    return float(best) if below is None else float((best + below) / 2)


def calibrate(ratio: np.ndarray, quality: np.ndarray, spare: float = 0.002) -> float:
    """The cut with the best balanced accuracy among those that reject at most a share ``spare`` of the trusted rows."""
    good, bad = np.sort(ratio[quality == 1]), np.sort(ratio[quality != 1])
    if not len(good):
        return -np.inf
    highest = good[int(spare * len(good))]
    cuts = np.unique(np.concatenate([good[good <= highest], [highest]]))
    gain = np.searchsorted(bad, cuts) / max(1, len(bad)) - np.searchsorted(good, cuts) / len(good)
    best = cuts[int(np.argmax(gain))]
    below = bad[bad < best]
    return float((best + below[-1]) / 2) if len(below) else float(best)


def score_quality(docs: DataFrame, model: RatioModel, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    return map_texts(docs, text_col, [id_col], BASE + ", log_ratio double, kept boolean", lambda text: by_block(text, model.verdict, lower=False))


def keep_quality(docs: DataFrame, model: RatioModel, text_col: str = "text") -> DataFrame:
    """The rows of docs that pass, with all their columns."""
    return filter_texts(docs, text_col, lambda text: by_block(text, model.verdict, lower=False)["kept"])
