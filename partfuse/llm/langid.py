"""Language identification: averaged hashed subword embeddings and a linear softmax, trained by SGD in numpy on shards of all labelled rows.

Subwords are byte n-grams (2 to 4) of words with their edges.  After training the embedding and the softmax fold into one
integer table of logits per bucket, so a whole text costs a few gathers a byte, and scores don't depend on how rows are dealt.

Defined results: null texts and texts without a letter get ``und`` and score 0; without any labelled row every text does; a text of any length is read
whole, in training and after; of languages that tie the first in order of their names counts; repeated rows each get a row, and an id that repeats is
trained on once, with its least language and text; an empty table gives an empty result; null ids are identified but not trained on; ``keep_identified``
passes all columns on whatever their names, and ``identify`` has its own columns after the kept ones.
"""

from __future__ import annotations

import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import by_block, filter_texts, map_texts
from .textkernel import LOWER, SPACE, Block, blocks

BITS, DIM, SCALE = 14, 16, 4096
ORDERS = (2, 3, 4)
#: Ids and characters of a shard, on average: what one task keeps as features at a time.
SHARD_IDS, SHARD_CHARS = 3000, 24_000_000
EPOCHS, SHARD_EPOCHS = 4, 2
TEMPERATURES, CELLS = (0.1, 0.2, 0.35, 0.5, 0.7, 1.0, 1.4, 2.0), 10_000
UNKNOWN = "und"

_PLAIN = np.where(SPACE, 32, LOWER).astype(np.uint32)
for _c in range(33, 127):
    if not chr(_c).isalpha():
        _PLAIN[_c] = 32
_ASCII_LETTER = np.array([i < 128 and chr(i).isalpha() for i in range(256)])


def subwords(block: Block) -> list[tuple[np.ndarray, np.ndarray]]:
    """For each order: bucket by byte, and whether the n-gram counts (not two edges in a row, not over a document's end)."""
    b = _PLAIN[block.buf]
    edge = b == 32
    out = []
    for k in ORDERS:
        n = max(0, len(b) - k + 1)
        h = np.full(n, k, dtype=np.uint32)
        ok = np.ones(n, dtype=bool)
        for j in range(k):
            h = (h ^ b[j : j + n]) * np.uint32(0x01000193)
            if 0 < j < k - 1:
                ok &= ~edge[j : j + n]
        ok &= ~(edge[:n] & edge[k - 1 :]) if k == 2 else True
        for back in range(1, k):
            at = block.starts[1:-1] - back
            ok[at[(at >= 0) & (at < n)]] = False
        h ^= h >> np.uint32(15)
        out.append((((h * np.uint32(0x85EBCA6B)) >> np.uint32(32 - BITS)).astype(np.int64), ok))
    return out


def has_letter(block: Block) -> np.ndarray:
    count = np.zeros(len(block.buf) + 1, dtype=np.int64)
    np.cumsum(_ASCII_LETTER[block.buf], out=count[1:])
    found = count[block.starts[1:]] > count[block.starts[:-1]]
    for i in np.flatnonzero(~found):
        found[i] = any(c.isalpha() for c in block.text(i))
    return found


class LanguageModel:
    def __init__(self, languages: list[str], table: np.ndarray, temperature: float, reject_below: float):
        self.languages, self.table, self.temperature, self.reject_below = languages, table, temperature, reject_below

    def logits(self, block: Block) -> np.ndarray:
        total = np.zeros((block.docs, len(self.languages)), dtype=np.int64)
        count = np.zeros(block.docs, dtype=np.int64)
        for h, ok in subwords(block):
            cut = np.minimum(block.starts, len(h))
            run = np.zeros(len(h) + 1, dtype=np.int64)
            np.cumsum(ok, out=run[1:])
            count += run[cut[1:]] - run[cut[:-1]]
            for c in range(len(self.languages)):
                np.cumsum(self.table[c][h] * ok, out=run[1:])
                total[:, c] += run[cut[1:]] - run[cut[:-1]]
        return total / (SCALE * np.maximum(count, 1)[:, None])

    def predict(self, block: Block) -> dict[str, np.ndarray]:
        if not self.languages:
            none = np.zeros(block.docs, dtype=np.int64)
            return {"best": none - 1, "score": none.astype(float), "rejected": none == 0}
        z = self.logits(block) / self.temperature
        p = np.exp(z - z.max(axis=1, keepdims=True))
        p /= p.sum(axis=1, keepdims=True)
        known = has_letter(block)
        best, score = np.where(known, p.argmax(axis=1), -1), np.where(known, p.max(axis=1), 0.0)
        return {"best": best, "score": score, "rejected": ~known | (score < self.reject_below)}

    def columns(self, text: pa.Array) -> dict:
        out = by_block(text, self.predict)
        names = np.array([*self.languages, UNKNOWN], dtype=object)
        return {"lang_pred": pa.array(names[out["best"]], pa.string()), "score": out["score"], "rejected": out["rejected"]}


def _features(texts: list[str]) -> list[tuple[np.ndarray, np.ndarray]]:
    """Buckets of each text and their shares; at most 1 << BITS of them however long the text is."""
    out = []
    for b in blocks(pa.array(texts, pa.large_string())):
        grams = subwords(b)
        for i in range(b.docs):
            own = [h[b.starts[i] : min(b.starts[i + 1], len(h))][ok[b.starts[i] : min(b.starts[i + 1], len(h))]] for h, ok in grams]
            ids, n = np.unique(np.concatenate(own), return_counts=True)
            out.append((ids, (n / max(1, n.sum())).astype(np.float32)))
    return out


def _cut(text: str, key: str) -> str:
    """A piece of 20 to 160 characters at a place that the key decides; short texts as they are."""
    if len(text) <= 40:
        return text
    rng = np.random.default_rng(zlib.crc32(key.encode()))
    n = int(rng.integers(20, 160))
    at = int(rng.integers(0, max(1, len(text) - n)))
    return text[at : at + n]


Features = list[tuple[np.ndarray, np.ndarray]]


def train(whole: Features, pieces: Features, own: np.ndarray, languages: int, epochs: int = 4, seed: int = 7, rate: float = 1.0) -> np.ndarray:
    """Integer logits (by language, by bucket) from SGD over whole texts and short pieces of them; languages that no text has get zeros."""
    rng = np.random.default_rng(seed)
    x, seen = [*whole, *pieces], np.unique(own)
    y = np.searchsorted(seen, np.concatenate([own, own]))
    emb = (rng.standard_normal((1 << BITS, DIM)) * 0.1).astype(np.float32)
    out = np.zeros((DIM, len(seen)), np.float32)
    out[: min(DIM, len(seen)), : min(DIM, len(seen))] += np.eye(min(DIM, len(seen)), dtype=np.float32)
    for e in range(epochs):
        step = rate * (1 - e / epochs)
        for i in rng.permutation(len(x)):
            ids, w = x[i]
            if not len(ids):
                continue
            v = w @ emb[ids]
            z = v @ out
            p = np.exp(z - z.max())
            p /= p.sum()
            p[y[i]] -= 1
            back = out @ p
            out -= 0.1 * step * np.outer(v, p)
            # the gradient of an averaged embedding, scaled up so that rare subwords move as well
            emb[ids] -= (step * 20) * w[:, None] * back[None, :]
    table = np.zeros((languages, 1 << BITS), np.int64)
    table[seen] = np.round((emb @ out).T * SCALE).astype(np.int64)
    return table


def fit(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", shard_ids: int = SHARD_IDS) -> LanguageModel:
    """Trains on all rows with id, text and language: models of shards of the ids, whose logits are averaged by their texts.

    A language's logits are averaged over the shards that have it.  A tenth of the ids (where there are 50 rows or more) is kept from training and
    calibrates temperature and rejection.  Sums are of integers, and shards go by ids, so the model does not depend on how rows are dealt.
    """
    key = F.col("id")
    usable = docs.select(F.col(id_col).cast("string").alias("id"), F.col(text_col).alias("t"), F.col(lang_col).cast("string").alias("l")).filter("id is not null and t is not null and l is not null")
    by_language = usable.groupBy("l").agg(F.count("*").alias("n"), F.sum(F.length("t")).alias("chars")).collect()  # a row per language
    languages = sorted(r["l"] for r in by_language)
    if not languages:
        return LanguageModel([], np.zeros((0, 1 << BITS), np.int64), 1.0, 1.0)
    rows, chars = sum(r["n"] for r in by_language), sum(r["chars"] for r in by_language)
    shards = max(-(-rows // shard_ids), -(-chars // SHARD_CHARS), 1)
    held = (F.crc32(F.concat(key, F.lit("-held"))) % 10 == 9) if rows >= 50 else F.lit(False)
    dealt = usable.filter(~held).withColumn("shard", F.pmod(F.xxhash64(key, F.lit("shard")), F.lit(shards)).cast("int")).repartition(shards, "shard")
    dealt = dealt.sortWithinPartitions("shard", F.crc32(key), "id", "l", "t")

    def learn(batches):
        total, weight = np.zeros((len(languages), 1 << BITS), np.int64), np.zeros(len(languages), np.int64)
        whole, pieces, own, now, last = [], [], [], None, None

        def close() -> None:
            if own:
                mine = np.array(own)
                seen = np.unique(mine)
                total[seen] += len(own) * train(whole, pieces, mine, len(languages), EPOCHS if shards == 1 else SHARD_EPOCHS)[seen]
                weight[seen] += len(own)
            for x in (whole, pieces, own):
                x.clear()

        for batch in batches:
            for lo in range(0, batch.num_rows, 64):
                fresh = []
                for i, t, v, g in zip(*(c.to_pylist() for c in batch.slice(lo, 64).columns), strict=True):
                    if i != last:  # an id that repeats counts once
                        fresh.append((i, t, v, g))
                    last = i
                for (_, _, v, g), a, b in zip(fresh, _features([t for _, t, _, _ in fresh]), _features([_cut(t, i) for i, t, _, _ in fresh]), strict=True):
                    if g != now:
                        close()
                    now = g
                    whole.append(a)
                    pieces.append(b)
                    own.append(languages.index(v))
        close()
        for c in np.flatnonzero(weight):
            at = np.arange(1 << BITS, dtype=np.int32)
            yield pa.RecordBatch.from_arrays([pa.array(np.full(1 << BITS, c, np.int32)), pa.array(at), pa.array(total[c]), pa.array(np.full(1 << BITS, weight[c]))], names=["c", "bucket", "v", "n"])

    sums = dealt.select("id", "t", "l", "shard").mapInArrow(learn, "c int, bucket int, v long, n long").groupBy("c", "bucket").agg(F.sum("v").alias("v"), F.sum("n").alias("n")).toArrow()  # at most a row per language and bucket
    c, bucket, v, n = (np.asarray(x.combine_chunks()) for x in sums.columns)
    table = np.zeros((len(languages), 1 << BITS), np.int64)
    table[c, bucket] = np.round(v / n).astype(np.int64)
    judge = usable.filter(held) if rows >= 50 else usable
    return _calibrated(judge.groupBy("id").agg(F.min(F.struct("l", "t")).alias("r")).select("id", "r.l", "r.t"), LanguageModel(languages, table, 1.0, 0.0))


def _calibrated(rows: DataFrame, model: LanguageModel) -> LanguageModel:
    """The temperature of least loss over all judging texts and pieces, and a rejection below nearly all of the right answers."""

    def judge(batches):
        for batch in batches:
            for lo in range(0, batch.num_rows, 256):
                ids, langs, texts = (c.to_pylist() for c in batch.slice(lo, 256).columns)
                y = np.array([model.languages.index(v) for v in langs])
                for own in (texts, [_cut(x, k) for x, k in zip(texts, ids, strict=True)]):
                    z = np.concatenate([model.logits(b) for b in blocks(pa.array(own, pa.large_string()))])
                    for i, t in enumerate(TEMPERATURES):
                        p = np.exp((z - z.max(axis=1, keepdims=True)) / t)
                        p /= p.sum(axis=1, keepdims=True)
                        loss = np.round(-np.log(np.maximum(p[np.arange(len(y)), y], 1e-9)) * 1e6).astype(np.int64)
                        cell = np.where(p.argmax(axis=1) == y, np.floor(p.max(axis=1) * CELLS), -1).astype(np.int32)
                        yield pa.RecordBatch.from_arrays([pa.array(np.full(len(y), i, np.int32)), pa.array(cell), pa.array(loss)], names=["i", "cell", "loss"])

    got = rows.mapInArrow(judge, "i int, cell int, loss long").groupBy("i", "cell").agg(F.count("*").alias("n"), F.sum("loss").alias("loss")).collect()  # at most CELLS + 2 rows per temperature
    loss = [sum(r["loss"] for r in got if r["i"] == i) for i in range(len(TEMPERATURES))]
    least = int(np.argmin(loss))
    right = sorted((r["cell"], r["n"]) for r in got if r["i"] == least and r["cell"] >= 0)
    count, reject = np.cumsum([n for _, n in right]), 0.0
    if right:
        reject = min(0.5, right[int(np.searchsorted(count, int(0.001 * (count[-1] - 1)), side="right"))][0] / CELLS * 0.9)
    return LanguageModel(model.languages, model.table, TEMPERATURES[least], reject)


def identify(docs: DataFrame, model: LanguageModel, keep: list[str], text_col: str = "text") -> DataFrame:
    return map_texts(docs, text_col, keep, "lang_pred string, score double, rejected boolean", model.columns)


def keep_identified(docs: DataFrame, model: LanguageModel, text_col: str = "text") -> DataFrame:
    return filter_texts(docs, text_col, lambda text: ~by_block(text, model.predict)["rejected"])
