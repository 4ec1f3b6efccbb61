"""Benchmark decontamination: size-partitioned MinHash containment search for short test items inside long documents.

Words are runs of letters and digits, lower-cased; a shingle is five words (a shorter item is one shingle of all its words).  Documents
fall into classes by the power of two above their number of shingles.  A class has its own number of MinHash bins, twice that
power, so that however long a document is, an item shingle survives as the minimum of its bin with a probability above 0.78;
an item of m contained shingles is then missed with a probability under 0.22^m.  A candidate shares one bin minimum with
an item's signature of that class; containment is then counted on the words themselves.  An item of fewer than FEW shingles is not left to
that chance: any of its shingles in a document makes it a candidate there, so short items are found exactly.

Items are searched in blocks of bounded size against all documents, so only a block is ever sent to the executors.

Defined results: null or empty texts and items match nothing; a text of any length is searched whole; equal items, and items that tie at a document, are each
reported; a repeated document row is reported again, and so is a repeated item row; an empty table on either side gives an empty result
(``drop_leaks`` then keeps all rows); ``drop_leaks`` passes all columns on whatever their names; where the documents' id column has the name of a result
column, ``find_leaks`` returns it as ``doc_<name>``.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_type
from pyspark.sql.types import StructField, StructType

from .textkernel import NOT_ALNUM, Block, blocks

WORDS, THRESHOLD, FEW = 5, 0.8, 8
BLOCK_BYTES = 16 << 20
_FILTER = 1 << 21


def _words(block: Block, i: int) -> list[bytes]:
    a, b = block.offsets[i], block.offsets[i + 1]
    return [block.buf[s:e].tobytes() for s, e in zip(block.begin[a:b], block.end[a:b], strict=True)]


def class_of(n: int) -> int:
    """Bits of the bins for a document of n shingles: twice the next power of two."""
    return max(1, int(n - 1).bit_length()) + 1


def bin_minima(sorted_hashes: np.ndarray, bits: int) -> np.ndarray:
    """The least hash of each bin that has any; a bin is the hashes with equal leading bits."""
    lead = sorted_hashes >> np.uint64(64 - bits)
    first = np.ones(len(lead), dtype=bool)
    first[1:] = lead[1:] != lead[:-1]
    return sorted_hashes[first]


def _owners(value: np.ndarray, owner: np.ndarray, wanted: np.ndarray) -> np.ndarray:
    """Owners of the wanted hashes in a sorted index."""
    lo, hi = np.searchsorted(value, wanted, "left"), np.searchsorted(value, wanted, "right")
    return np.concatenate([owner[a:b] for a, b in zip(lo[hi > lo], hi[hi > lo], strict=True)] or [np.zeros(0, np.int64)])


class ItemIndex:
    """Signatures of the items by shingle length and document class, built on first use."""

    def __init__(self, items: list[tuple], threshold: float):
        self.threshold, self.items, self.hashes = threshold, [], {}
        texts = [t for _, t in items]
        n = 0
        for b in blocks(pc.utf8_lower(pa.array(texts, pa.large_string())), lower=False, separators=NOT_ALNUM):
            grams = {k: b.shingles(k) for k in range(1, WORDS + 1)}
            for i in range(b.docs):
                words = _words(b, i)
                if words:
                    k = min(WORDS, len(words))
                    h, at = grams[k]
                    own = np.unique(h[(at >= b.offsets[i]) & (at < b.offsets[i + 1])])
                    self.hashes.setdefault(k, []).append((len(self.items), own))
                    self.items.append((items[b.first + i][0], {b" " + b" ".join(words[j : j + k]) + b" " for j in range(len(words) - k + 1)}))
            n += b.docs
        self.bits: dict[int, np.ndarray] = {}
        for k, per in self.hashes.items():
            bits = np.zeros(_FILTER, dtype=bool)
            bits[(np.concatenate([h for _, h in per]) & np.uint64(_FILTER - 1)).astype(np.int64)] = True
            self.bits[k] = bits
        #: Shingles of the items with fewer than FEW, with their owners, sorted.
        self.few: dict[int, tuple[np.ndarray, np.ndarray]] = {}
        for k, per in self.hashes.items():
            short = [(h, np.full(len(h), i)) for i, h in per if len(h) < FEW]
            if short:
                value, owner = (np.concatenate(x) for x in zip(*short, strict=True))
                order = np.argsort(value, kind="stable")
                self.few[k] = value[order], owner[order]
        self._signatures: dict[tuple[int, int], tuple[np.ndarray, np.ndarray]] = {}

    def signature(self, k: int, bits: int) -> tuple[np.ndarray, np.ndarray]:
        if (k, bits) not in self._signatures:
            parts = [(bin_minima(h, bits), i) for i, h in self.hashes[k]]
            value = np.concatenate([p for p, _ in parts])
            owner = np.concatenate([np.full(len(p), i) for p, i in parts])
            order = np.argsort(value, kind="stable")
            self._signatures[k, bits] = value[order], owner[order]
        return self._signatures[k, bits]

    def candidates(self, k: int, hashes: np.ndarray) -> np.ndarray:
        own = np.unique(hashes)
        mine = bin_minima(own, class_of(len(own)))
        value, owner = self.signature(k, class_of(len(own)))
        mine = mine[self.bits[k][(mine & np.uint64(_FILTER - 1)).astype(np.int64)]]
        found = [_owners(value, owner, mine)]
        if k in self.few:
            found.append(_owners(*self.few[k], own[self.bits[k][(own & np.uint64(_FILTER - 1)).astype(np.int64)]]))
        return np.unique(np.concatenate(found))

    def search(self, text: pa.Array) -> tuple[list[int], dict[str, list]]:
        rows, out = [], {"item": [], "shared": [], "total": []}
        for b in blocks(pc.utf8_lower(text), lower=False, separators=NOT_ALNUM):
            found: dict[int, set[int]] = {}
            for k in self.hashes:
                h, at = b.shingles(k)
                hit = np.flatnonzero(self.bits[k][(h & np.uint64(_FILTER - 1)).astype(np.int64)])
                cut = np.searchsorted(at, b.offsets)
                for i in np.unique(b.doc[at[hit]]):  # documents without a shingle in the filter cannot share a minimum
                    if len(c := self.candidates(k, h[cut[i] : cut[i + 1]])):
                        found.setdefault(int(i), set()).update(c.tolist())
            for i, items in sorted(found.items()):
                line = b" " + b" ".join(_words(b, i)) + b" "
                for j in sorted(items):
                    shingles = self.items[j][1]
                    shared = sum(s in line for s in shingles)
                    if shared >= self.threshold * len(shingles):
                        rows.append(b.first + i)
                        out["item"].append(j)
                        out["shared"].append(shared)
                        out["total"].append(len(shingles))
        return rows, out


def item_blocks(items: DataFrame, item_col: str, text_col: str, threshold: float) -> Iterator[ItemIndex]:
    """Indexes of bounded size that together hold every item once."""
    rows = items.select(F.col(item_col).alias("i"), F.coalesce(F.col(text_col), F.lit("")).alias("t"))
    size = rows.agg(F.sum(F.octet_length("t"))).first()[0] or 0
    n = -(-size // BLOCK_BYTES) or 1
    for k in range(n):
        part = rows if n == 1 else rows.filter(F.pmod(F.xxhash64("t", "i"), F.lit(n)) == k)
        yield ItemIndex([(r["i"], r["t"]) for r in part.collect()], threshold)


def find_leaks(docs: DataFrame, items: DataFrame, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text: str = "text", threshold: float = THRESHOLD) -> DataFrame:
    """One row per document row and item of which the document holds at least the threshold's share of shingles."""
    item_type = items.schema[item_col].dataType
    found = [StructField("item_id", item_type), *StructType.fromDDL("shared_shingles int, item_shingles int, containment double").fields]
    own = docs.schema[id_col]
    schema = StructType([StructField(f"doc_{id_col}" if id_col in {f.name for f in found} else id_col, own.dataType, own.nullable), *found])
    id_type = to_arrow_type(item_type)
    source, out = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")), None
    for index in item_blocks(items, item_col, item_text, threshold):

        def run(batches, index=index):
            for batch in batches:
                rows, got = index.search(batch.column(1))
                if rows:
                    shared, total = np.array(got["shared"], np.int32), np.array(got["total"], np.int32)
                    ids = pa.array([index.items[j][0] for j in got["item"]], id_type)
                    yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array(rows)), ids, pa.array(shared), pa.array(total), pa.array(shared / total)], names=schema.names)

        part = source.mapInArrow(run, schema)
        out = part if out is None else out.unionByName(part)
    return out


def drop_leaks(docs: DataFrame, items: DataFrame, text_col: str = "text", item_col: str = "item_id", item_text: str = "text", threshold: float = THRESHOLD) -> DataFrame:
    """The documents that hold no item, with all their columns."""
    at = docs.columns.index(text_col)
    for index in item_blocks(items, item_col, item_text, threshold):

        def run(batches, index=index):
            for batch in batches:
                keep = np.ones(batch.num_rows, dtype=bool)
                keep[index.search(batch.column(at))[0]] = False
                yield batch.filter(pa.array(keep))

        docs = docs.mapInArrow(run, docs.schema)
    return docs
