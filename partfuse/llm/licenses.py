"""License scans: winnowed fingerprints of license templates in an inverted index pick candidates, banded alignment decides.

A fingerprint is the least hash of each window of WINDOW consecutive runs of GRAM words, chosen alike in documents and templates, so a document and
a template that share GRAM + WINDOW - 1 words in a row share a fingerprint.  A template of fewer than SHORT words has too few windows for
that: all its runs of SHORT_GRAM words (or its one word) are indexed, and looked up at every place of a document.  Hits of one template on one
diagonal are a candidate.  One that has too few of the template's words nearby to reach the coverage is dropped, else the
template is aligned inside a band around its diagonal, and the share of its words that match in order is its coverage.

What is found: every occurrence that reaches the coverage inside the band and keeps such a run unbroken.  With a coverage of 0.8, a template of less
than 10 words has one word changed at most, so without insertions two words in a row are left from four words on.

Whole texts are scanned.  Defined results: null and empty texts match nothing, and neither do null and empty templates; every separate occurrence of a
template is a row of its own; templates that cover the same words are each reported, in the order of their names; a repeated document row is reported
again; an empty table, or no templates, gives an empty result; of the documents' columns only id and text are read, and where the id column has the
name of a result column it is returned as ``doc_<name>``.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import StructField, StructType

from .license_texts import TEMPLATES
from .textkernel import NOT_ALNUM, Block, blocks

GRAM, WINDOW, BAND, COVERAGE = 3, 2, 6, 0.8
SHORT, SHORT_GRAM = 10, 2
MAX_TEMPLATE_BYTES = 8 << 20


def winnow(hashes: np.ndarray) -> np.ndarray:
    """Positions chosen by winnowing: the last least hash of every window; all positions where there are fewer than a window."""
    n = len(hashes)
    if n <= WINDOW:
        return np.arange(n)
    view = np.lib.stride_tricks.sliding_window_view(hashes, WINDOW)
    return np.unique(np.arange(n - WINDOW + 1) + WINDOW - 1 - view[:, ::-1].argmin(axis=1))


def align(doc: np.ndarray, template: np.ndarray, diagonal: int) -> tuple[int, int, int]:
    """(matched words, first, last matched word) of the best in-order match of a template near a diagonal (document minus template place).

    Longest common subsequence inside the band; of equal ones the match that ends first and starts last.
    """
    width, lo = 2 * BAND + 1, diagonal - BAND
    best = [(0, 0)] * (width + 1)  # (matched, minus the words spanned) by diagonal of the row above
    starts = [-1] * (width + 1)
    done = (0, 0, -1, -1)
    for t, word in enumerate(template):
        now, begun = [(0, 0)] * (width + 1), [-1] * (width + 1)
        for k in range(width):
            d = lo + k + t
            score, start = (best[k + 1], starts[k + 1])  # the template word is missing in the document
            if k and now[k - 1] > score:
                score, start = now[k - 1], begun[k - 1]  # an extra document word
            if 0 <= d < len(doc) and doc[d] == word:
                first = starts[k] if starts[k] >= 0 else d
                hit = (best[k][0] + 1, -(d - first))
                if hit >= score:
                    score, start = hit, first
                    if (hit[0], hit[1]) > done[:2]:
                        done = (*hit, first, d)
            now[k], begun[k] = score, start
        best, starts = now, begun
    return done[0], done[2], done[3]


class TemplateIndex:
    """Inverted indexes from fingerprint to (template, place), by the words of a run: GRAM ones winnowed, shorter ones whole."""

    def __init__(self, templates: dict[str, str], coverage: float = COVERAGE):
        self.names, self.coverage = sorted(n for n, t in templates.items() if t), coverage
        self.words: list[np.ndarray] = []
        found: dict[int, list[tuple]] = {}
        for b in blocks(pc.utf8_lower(pa.array([templates[n] for n in self.names], pa.large_string())), lower=False, separators=NOT_ALNUM):
            grams = {g: b.shingles(g) for g in range(1, GRAM + 1)}
            for i in range(b.docs):
                words = b.hash[b.offsets[i] : b.offsets[i + 1]]
                g = GRAM if len(words) >= SHORT else min(SHORT_GRAM, len(words))
                if g:
                    h, at = grams[g]
                    own = h[(at >= b.offsets[i]) & (at < b.offsets[i + 1])]
                    pick = winnow(own) if g == GRAM else np.arange(len(own))
                    found.setdefault(g, []).append((own[pick], np.full(len(pick), len(self.words)), pick))
                self.words.append(words)
        self.index: dict[int, tuple[np.ndarray, ...]] = {}
        for g, parts in found.items():
            value, owner, place = (np.concatenate(x) for x in zip(*parts, strict=True))
            order = np.argsort(value, kind="stable")
            maybe = np.zeros(1 << 16, dtype=bool)
            maybe[(value & np.uint64(0xFFFF)).astype(np.int64)] = True
            self.index[g] = value[order], owner[order], place[order], maybe

    def hits(self, b: Block) -> np.ndarray:
        """Rows (document, template, diagonal, place) of the fingerprints that documents share with templates."""
        out = []
        for g, (value, owner, place, maybe) in self.index.items():
            h, at = b.shingles(g)
            near = np.flatnonzero(maybe[(h & np.uint64(0xFFFF)).astype(np.int64)])
            near = near[value[np.minimum(np.searchsorted(value, h[near]), len(value) - 1)] == h[near]]
            if g == GRAM:  # only a document's own fingerprints count
                cut = np.searchsorted(at, b.offsets)
                docs = np.unique(b.doc[at[near]])
                chosen = np.concatenate([cut[i] + winnow(h[cut[i] : cut[i + 1]]) for i in docs]) if len(docs) else near
                near = np.intersect1d(near, chosen, assume_unique=True)
            lo, n = np.searchsorted(value, h[near], "left"), np.searchsorted(value, h[near], "right")
            n -= lo
            which = np.repeat(lo, n) + np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
            doc = np.repeat(b.doc[at[near]], n)
            p = np.repeat(at[near] - b.offsets[b.doc[at[near]]], n)
            out.append(np.stack([doc, owner[which], p - place[which], p], axis=1))
        rows = np.concatenate(out) if out else np.zeros((0, 4), np.int64)
        return rows[np.lexsort(rows.T[::-1])]

    def _enough(self, doc: np.ndarray, template: int, diagonal: int) -> bool:
        """Whether the band around a diagonal has words enough of the template for its coverage."""
        words = self.words[template]
        near = doc[max(0, diagonal - BAND) : max(0, diagonal + len(words) + 2 * BAND)]
        return int(np.isin(words, near).sum()) >= self.coverage * len(words)

    def scan(self, text: pa.Array) -> tuple[list[int], dict[str, list]]:
        rows: list[int] = []
        out: dict[str, list] = {k: [] for k in ("template", "coverage", "matched_words", "span_begin", "span_end")}
        for b in blocks(pc.utf8_lower(text), lower=False, separators=NOT_ALNUM):
            hits = self.hits(b)
            i, done = 0, {}  # done: words of a document that an occurrence of a template has taken
            while i < len(hits):
                doc, template, diagonal, place = (int(x) for x in hits[i])
                taken = done.get((doc, template), 0)
                if place < taken:
                    i += 1
                    continue
                at, words = b.offsets[doc] + taken, self.words[template]
                rest = b.hash[at : b.offsets[doc + 1]]
                matched = 0
                if self._enough(rest, template, diagonal - taken):
                    matched, first, end = align(rest, words, diagonal - taken)
                if matched < self.coverage * len(words):
                    same = hits[i, :3]
                    while i < len(hits) and (hits[i, :3] == same).all():  # these would be aligned alike
                        i += 1
                    continue
                chars = lambda stop, d=doc: int(((b.buf[b.starts[d] : stop] & 0xC0) != 0x80).sum())
                rows.append(b.first + doc)
                for k, v in (("template", self.names[template]), ("coverage", matched / len(words)), ("matched_words", matched), ("span_begin", chars(b.begin[at + first])), ("span_end", chars(b.end[at + end]))):
                    out[k].append(v)
                done[doc, template] = taken + end + 1  # another occurrence may begin after it
                i += 1
        return rows, out


def templates_from(df: DataFrame, name_col: str, text_col: str) -> dict[str, str]:
    """Templates of a table, after a check of its size."""
    size = df.agg(F.sum(F.octet_length(F.coalesce(F.col(text_col), F.lit(""))))).first()[0] or 0
    if size > MAX_TEMPLATE_BYTES:
        raise ValueError(f"templates take {size} bytes; scan them in parts of at most {MAX_TEMPLATE_BYTES}")
    return {str(r[0]): r[1] for r in df.select(name_col, text_col).collect() if r[1]}


def scan_licenses(docs: DataFrame, templates: dict[str, str] | None = None, id_col: str = "doc_id", text_col: str = "text", coverage: float = COVERAGE) -> DataFrame:
    """One row per occurrence: id, template, coverage, matched_words, span_begin and span_end (characters, end exclusive)."""
    index = TemplateIndex(TEMPLATES if templates is None else templates, coverage)
    found = StructType.fromDDL("template string, coverage double, matched_words int, span_begin long, span_end long").fields
    own = docs.schema[id_col]
    schema = StructType([StructField(f"doc_{id_col}" if id_col in {f.name for f in found} else id_col, own.dataType, own.nullable), *found])

    def run(batches):
        for t in batches:
            rows, got = index.scan(t.column(1))
            if rows:
                kinds = (pa.string(), pa.float64(), pa.int32(), pa.int64(), pa.int64())
                yield pa.RecordBatch.from_arrays([t.column(0).take(pa.array(rows)), *(pa.array(v, k) for v, k in zip(got.values(), kinds, strict=True))], names=schema.names)

    return docs.select(id_col, text_col).mapInArrow(run, schema)
