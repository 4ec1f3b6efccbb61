"""Katz backoff language model: Good-Turing discounted counts, exactly normalised backoff weights, recursive evaluation per token.

The corpus is packed once into a table of chunks (about CHUNK_TOKENS tokens each, training texts apart from held-out ones): a local vocabulary
and its codes.  Order by order, each chunk sends its *distinct* n-grams with their training counts to the bucket of their context, so a
frequent n-gram costs one entry a chunk however often it occurs.  A bucket adds the counts up, stores its part of the model and answers each
chunk in the order of its entries.  A context that alone would fill a bucket (its count is known from the order below) is dealt out by
its words as well, so no key is ever whole in one task.

The model is a set of tables, one for each order, partitioned by kind and dealt by bucket: ``ngrams`` rows hold a bucket's contexts, words and
counts; ``contexts_of`` and ``ngrams_of`` give them as plain rows with discounted counts and backoff weights.

A word's global number comes from its place among the words of its bucket by falling count, so numbers are exact, and small for frequent
words.  Entries are sorted by these numbers and packed by column.  A chunk has at most one entry for each of its n-grams and one message
for each bucket that gets one, so bytes and messages grow with the tokens.

Why a bucket can give the backoff weights of its contexts: the discounted mass follows from the numbers of successors with counts of 1 to
DISCOUNTED; the lower-order mass of the successors is a sum over their own counts in the order below (each chunk sends them along)
over one divisor, which belongs to the shortened context and is known to who asks.  Only chunks of held-out texts ask for weights.

Tokens: ASCII letters lower-cased, words ``[^\\x20\\x09-\\x0D]+``, then one end; the contexts of a text's first words are filled with ends.

Defined results: a null or empty text has one token, the end; a text of any length is scored whole; repeated rows count, and are scored, each;
other columns of the input are not read, whatever their names; without training rows every word is unknown and has probability 1; an empty
table gives an empty result.  Equal counts are ordered by the words' hashes, so the numbers, and scores, do not depend on how rows are dealt.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, StructType

from .common import drop_table, materialise, materialise_bucketed
from .packing import pack, pack_flags, pack_sorted, unpack, unpack_flags, unpack_sorted
from .textkernel import blocks, mix

CHUNK_TOKENS, BUCKET_TOKENS = 1_300_000, 1_500_000
#: There are at most so many buckets (they grow beyond that), and so at most that many contexts that are dealt out by their words.
MOST_BUCKETS = 200_000
DISCOUNTED = 5
END = np.uint64(0x5BD1E9955BD1E995)
_FACTOR = np.uint64(0xD6E8FEB86659FD93)


def distinct(keys: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Sorted distinct keys, each key's place among them, the sorting order, and where each distinct key begins in it."""
    order = np.argsort(keys)
    s = keys[order]
    new = np.ones(len(s), dtype=bool)
    np.not_equal(s[1:], s[:-1], out=new[1:])
    place = np.empty(len(s), dtype=np.int64)
    place[order] = np.cumsum(new) - 1
    starts = np.flatnonzero(new)
    return s[starts], place, order, starts


# --- chunks ------------------------------------------------------------------------------------------------------------


def pack_corpus(docs: DataFrame, id_col: str, text_col: str, held_col: str, chunk_tokens: int = CHUNK_TOKENS) -> DataFrame:
    """One row per chunk: its documents' ids, token counts, local vocabulary (sorted word hashes) and codes."""
    schema = StructType.fromDDL("chunk long, held boolean, n_tokens long, lengths binary, vocabulary binary, codes binary").add("ids", ArrayType(docs.schema[id_col].dataType))

    def flush(chunk: int, held: bool, ids, lengths, words) -> pa.RecordBatch:
        vocabulary, codes, _, _ = distinct(np.concatenate(words))
        own = pa.concat_arrays(ids)
        lists = pa.ListArray.from_arrays(pa.array([0, len(own)], pa.int32()), own)
        binary = [pa.array([x], pa.binary()) for x in (pack(np.concatenate(lengths)), pack_sorted(vocabulary), pack(codes))]
        return pa.RecordBatch.from_arrays([pa.array([chunk], pa.int64()), pa.array([held]), pa.array([len(codes)], pa.int64()), *binary, lists], names=schema.names)

    def run(batches):
        made = TaskContext.get().partitionId() << 32
        waiting = {False: ([], [], []), True: ([], [], [])}
        size = {False: 0, True: 0}
        for t in batches:
            marks = t.column(2).to_numpy(zero_copy_only=False).astype(bool)
            for held in (False, True):
                own = pa.array(marks == held)
                ids, texts = t.column(0).filter(own), t.column(1).filter(own)
                for b in blocks(texts):
                    a, n, w = waiting[held]
                    a.append(ids.slice(b.first, b.docs))
                    n.append(np.diff(b.offsets) + 1)
                    w.append(np.insert(b.hash, b.offsets[1:], END))
                    size[held] += len(w[-1])
                    if size[held] >= chunk_tokens:
                        yield flush(made, held, a, n, w)
                        made, size[held], waiting[held] = made + 1, 0, ([], [], [])
        for held in (False, True):
            if size[held]:
                yield flush(made, held, *waiting[held])
                made += 1

    return docs.select(id_col, text_col, held_col).mapInArrow(run, schema)


@dataclass
class Plan:
    """What all tasks need: buckets, the hot border, and for each finished order a few numbers and its hot contexts."""

    bits: int
    hot_above: int
    smoothing: dict[int, list[int]] = field(default_factory=dict)
    hot: dict[int, tuple[np.ndarray, np.ndarray, np.ndarray]] = field(default_factory=dict)  # hashes, successor counts of 1 to DISCOUNTED, lower mass


class Chunk:
    """A chunk's tokens and distinct n-grams.  Local codes are in the order of the words' global numbers.

    ids and counts: the answers to its words, which are sorted by hash.
    """

    def __init__(self, row: dict, ids: np.ndarray, counts: np.ndarray):
        self.held, self.lengths = row["held"], unpack(row["lengths"])
        order = np.argsort(ids)
        rank = np.empty(len(ids), np.int64)
        rank[order] = np.arange(len(ids))
        codes = rank[unpack(row["codes"])]
        self.ids, self.size = ids[order], len(ids)
        self.first = np.zeros(len(codes), dtype=bool)
        self.first[np.cumsum(self.lengths) - self.lengths] = True
        self.end = int(codes[-1])
        #: By order: code of the n-gram at each token, training counts, global words, and of each distinct n-gram its context and last word.
        self.code, self.n, self.words = {1: codes}, {1: counts[order]}, {1: [self.ids]}
        self.context: dict[int, np.ndarray] = {}
        self.word: dict[int, np.ndarray] = {}
        self.lower: dict[int, np.ndarray] = {}
        self.at: dict[int, np.ndarray] = {}  # context at each token, by order
        self.open: dict[int, np.ndarray] = {}
        self.few: dict[int, np.ndarray] = {}
        self.low: dict[int, np.ndarray] = {}
        self.n_at: dict[int, np.ndarray] = {}  # training count of the n-gram at each token

    def grow(self, k: int) -> None:
        """Distinct n-grams of order k from those of order k - 1; the context of ends alone has the code after the last."""
        below = self.code[k - 1]
        pad = len(self.words[k - 1][0])
        at = np.empty_like(below)
        at[1:] = below[:-1]
        at[self.first] = pad
        keys, self.code[k], order, starts = distinct(at * self.size + self.code[1])
        self.at[k], self.context[k], self.word[k] = at, keys // self.size, keys % self.size
        self.lower[k] = self.n[k - 1][below[order[starts]]]
        end = self.ids[self.end]
        self.words[k] = [np.append(w, end)[self.context[k]] for w in self.words[k - 1]] + [self.ids[self.word[k]]]
        if k > 2:
            del self.words[k - 1], self.code[k - 1]

    def totals(self, k: int) -> np.ndarray:
        """Training counts of the contexts of order k, the context of ends last."""
        return np.append(self.n[k - 1], self.n[1][self.end])

    def context_hash(self, k: int) -> np.ndarray:
        """Of each distinct n-gram's context."""
        acc = np.full(len(self.word[k]), np.uint64(k))
        for w in self.words[k][:-1]:
            acc = mix(acc * _FACTOR + w.astype(np.uint64))
        return acc

    def route(self, k: int, plan: Plan) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """The n-grams to ask for, sorted by bucket; borders of the buckets; and each one's context hash and mark of a hot context."""
        total = self.totals(k)[self.context[k]]
        h, hot = self.context_hash(k), total > plan.hot_above
        where = np.where(hot, mix(h + self.ids[self.word[k]].astype(np.uint64) * _FACTOR), h)
        bucket = (where >> np.uint64(64 - plan.bits)).astype(np.int64)
        wanted = np.flatnonzero(total > 0)  # nothing is known of a context that no training text has
        order = wanted[np.argsort(bucket[wanted], kind="stable")]
        return order, np.searchsorted(bucket[order], np.arange((1 << plan.bits) + 1)), h, hot

    def absorb(self, k: int, answers: list[list[bytes]], plan: Plan) -> None:
        """Puts the buckets' answers to the n-grams of order k in place."""
        order, cut, h, hot = self.route(k, plan)
        n = np.zeros(len(self.word[k]), np.int64)
        size = len(self.totals(k))
        self.open[k] = np.zeros(size, bool)
        if self.held:
            self.few[k], self.low[k] = np.zeros((DISCOUNTED, size), np.int64), np.zeros(size)
        at = 0
        for parts in answers:
            counts = unpack(parts[0])
            rows = order[at : at + len(counts)]
            n[rows] = counts
            at += len(counts)
            own = self.context[k][rows]
            heads = own[np.flatnonzero(np.diff(own, prepend=-1))]
            if self.held:
                for r in range(DISCOUNTED):
                    self.few[k][r, heads] = unpack(parts[1 + r])
                self.low[k][heads] = unpack(parts[1 + DISCOUNTED], np.float64)
                self.open[k][heads] = self.few[k][:, heads].any(axis=0)
            else:
                self.open[k][heads] = unpack_flags(parts[1])
        rows = np.flatnonzero(hot)
        if len(rows):
            hashes, few, low = plan.hot[k]
            place = np.searchsorted(hashes, h[rows])
            own = self.context[k][rows]
            self.open[k][own] = few[:, place].any(axis=0)
            if self.held:
                self.few[k][:, own], self.low[k][own] = few[:, place], low[place]
        self.n[k], self.n_at[k] = n, n[self.code[k]]


# --- counts ------------------------------------------------------------------------------------------------------------

ASK = "bucket int, chunk long, held boolean, parts array<binary>"
ANSWER = "part string, bucket int, chunk long, parts array<binary>, stats array<long>, low double"
_STATE = ["chunk", "held", "n_tokens", "lengths", "codes"]


def _batch(schema: str, rows: list[tuple]) -> pa.RecordBatch:
    kinds = {"int": pa.int32(), "long": pa.int64(), "boolean": pa.bool_(), "string": pa.string(), "double": pa.float64(), "array<binary>": pa.list_(pa.binary()), "array<long>": pa.list_(pa.int64())}
    names, types = zip(*(x.strip().split(" ") for x in schema.split(",")), strict=True)
    return pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], kinds[t]) for i, t in enumerate(types)], names=list(names))


def ask_words(corpus: DataFrame, bits: int) -> DataFrame:
    """Each chunk's vocabulary with its training counts, by bucket (the leading bits of a word's hash)."""

    def run(batches):
        for t in batches:
            for r in t.to_pylist():
                words, codes = unpack_sorted(r["vocabulary"]), unpack(r["codes"])
                n = np.zeros(len(words), np.int64) if r["held"] else np.bincount(codes, minlength=len(words))
                cut = np.append(np.searchsorted(words, np.arange(1 << bits, dtype=np.uint64) << np.uint64(64 - bits)), len(words))
                yield _batch(ASK, [(b, r["chunk"], r["held"], [pack_sorted(words[lo:hi]), pack(n[lo:hi])]) for b, (lo, hi) in enumerate(zip(cut[:-1], cut[1:], strict=True)) if hi > lo])

    return corpus.select("chunk", "held", "vocabulary", "codes").mapInArrow(run, ASK)


def _statistics(n: np.ndarray) -> list[int]:
    return [int((n == r).sum()) for r in range(1, DISCOUNTED + 2)] + [int(n.sum()), int((n > 0).sum())]


def answer_words(asked: DataFrame, bits: int) -> DataFrame:
    """Global numbers and counts in the order of each chunk's words, the bucket's part of the unigram table, and counts of counts."""

    def solve(t: pa.Table) -> pa.Table:
        rows = sorted(t.to_pylist(), key=lambda r: r["chunk"])
        bucket = rows[0]["bucket"]
        own = [unpack_sorted(r["parts"][0]) for r in rows]
        words, place, _, _ = distinct(np.concatenate(own))
        n = np.bincount(place, weights=np.concatenate([unpack(r["parts"][1]) for r in rows]), minlength=len(words)).astype(np.int64)
        number = np.empty(len(words), np.int64)
        number[np.lexsort((words, -n))] = np.arange(len(words)) * (1 << bits) + bucket
        ends = np.cumsum([0, *(len(x) for x in own)])
        out = [("answers", bucket, r["chunk"], [pack(number[place[a:b]]), pack(n[place[a:b]])], None, None) for r, a, b in zip(rows, ends[:-1], ends[1:], strict=True)]
        seen = n > 0
        out.append(("ngrams", bucket, None, [pack_sorted(words[seen]), pack(number[seen]), pack(n[seen])], None, None))
        return pa.Table.from_batches([_batch(ANSWER, [*out, ("stats", bucket, None, None, _statistics(n), None)])])

    return asked.groupBy("bucket").applyInArrow(solve, ANSWER)


def discounts(counts_of_counts: list[int]) -> np.ndarray:
    """Good-Turing factors of the counts 0 to DISCOUNTED (Katz's form, which leaves larger counts as they are).

    Where the counts of counts don't allow them (a factor outside (0, 1)), an absolute discount of n1 / (n1 + 2 n2) stands in.
    """
    n = [0, *counts_of_counts]
    out = np.ones(DISCOUNTED + 1)
    if not n[1]:
        return out
    tail = (DISCOUNTED + 1) * n[DISCOUNTED + 1] / n[1]
    for r in range(1, DISCOUNTED + 1):
        share = (r + 1) * n[r + 1] / (r * n[r]) if n[r] else 0.0
        out[r] = (share - tail) / (1 - tail) if tail < 1 else 0.0
    if np.all((out[1:] > 0) & (out[1:] < 1)):
        return out
    step = n[1] / (n[1] + 2 * n[2])
    return np.array([1.0] + [(r - step) / r if r > step else 0.5 for r in range(1, DISCOUNTED + 1)])


class Smoothing:
    """The factors of the orders that are counted so far."""

    def __init__(self, stats: dict[int, list[int]]):
        self.factor = {k: discounts(s[: DISCOUNTED + 1]) for k, s in stats.items()}
        self.tokens, self.types = stats[1][-2], stats[1][-1]
        seen = sum(s * (1 - self.factor[1][r]) * r for r, s in enumerate(stats[1][:DISCOUNTED], start=1))
        self.room = self.tokens
        self.unknown = seen / self.tokens if self.tokens else 1.0
        if self.unknown <= 0:  # nothing was discounted: one more token, that none has seen
            self.room = self.tokens + 1
            self.unknown = 1 / self.room

    def mass(self, k: int, n: np.ndarray) -> np.ndarray:
        """Discounted counts."""
        return n * np.where(n <= DISCOUNTED, self.factor[k][np.minimum(n, DISCOUNTED)], 1.0)

    def unigram(self, n: np.ndarray) -> np.ndarray:
        return np.where(n > 0, self.mass(1, n) / max(1, self.room), self.unknown)

    def base(self, n: np.ndarray) -> np.ndarray:
        return np.log10((n.astype(np.float64) + 0.1) / (self.tokens + 0.1 * (self.types + 1)))

    def room_of(self, k: int, total: np.ndarray, has_few: np.ndarray) -> np.ndarray:
        """Divisor of a context's discounted counts; one without a discounted count gets one more count, that no word has."""
        return total + ~(has_few & bool((self.factor[k] < 1).any()))

    def left(self, k: int, few: np.ndarray) -> np.ndarray:
        """What the discounts take from contexts with so many successors of counts 1 to DISCOUNTED."""
        return (few * (np.arange(1, DISCOUNTED + 1) * (1 - self.factor[k][1:]))[:, None]).sum(axis=0)

    def weight(self, k: int, total: np.ndarray, few: np.ndarray, low: np.ndarray, room_below: np.ndarray) -> np.ndarray:
        """Backoff weights: the mass that is left over the lower-order mass of the words never seen there, so all words sum to one."""
        room = self.room_of(k, total, few.any(axis=0))
        spare = np.where(room > total, 1.0, self.left(k, few)) / np.maximum(room, 1)
        return np.where(total > 0, spare / np.maximum(1 - low / np.maximum(room_below, 1), 1e-12), 1.0)


def ask_ngrams(corpus: DataFrame, answers: DataFrame, k: int, plan: Plan) -> DataFrame:
    """Each chunk's distinct n-grams of order k: global words, training counts, and their counts in the order below without the first word."""

    def fn(row: dict, _, c: Chunk) -> pa.Table:
        order, cut, _, hot = c.route(k, plan)
        n = np.zeros(len(c.word[k]), np.int64) if c.held else np.bincount(c.code[k], minlength=len(c.word[k]))
        out = []
        for b, (lo, hi) in enumerate(zip(cut[:-1], cut[1:], strict=True)):
            if hi > lo:
                own = order[lo:hi]
                columns = [pack(np.diff(c.words[k][0][own], prepend=0)), *(pack(w[own]) for w in c.words[k][1:])]
                out.append((b, row["chunk"], c.held, [*columns, pack(n[own]), pack(c.lower[k][own]), pack_flags(hot[own])]))
        return pa.Table.from_batches([_batch(ASK, out)])

    return _with_answers(corpus, answers, fn, k, plan, StructType.fromDDL(ASK), _STATE)


def answer_ngrams(asked: DataFrame, k: int, plan: Plan) -> DataFrame:
    """Counts in the order of each chunk's n-grams with what it needs of their contexts, the bucket's part of the table, and counts of counts.

    Rows of kind ``hot`` hold a bucket's part of the sums of a context that is dealt out by its words.
    """
    s = Smoothing(plan.smoothing)

    def solve(t: pa.Table) -> pa.Table:
        rows = sorted(t.to_pylist(), key=lambda r: r["chunk"])
        bucket, parts = rows[0]["bucket"], [r["parts"] for r in rows]
        columns = [np.concatenate([np.cumsum(unpack(p[0])) for p in parts]), *(np.concatenate([unpack(p[j]) for p in parts]) for j in range(1, k))]
        sizes = [int.from_bytes(p[k][:7], "little") for p in parts]
        ends = np.cumsum([0, *sizes])
        code = np.zeros(ends[-1], np.int64)
        for j, col in enumerate(columns):
            if j == k - 1:
                context = code
            top = int(col.max(initial=0)) + 1
            if (int(code.max(initial=0)) + 1) * top >= 1 << 63:
                col, top = distinct(col)[1], len(col)
            _, code, order, starts = distinct(code * top + col)
        n = np.bincount(code, weights=np.concatenate([unpack(p[k]) for p in parts]), minlength=len(starts)).astype(np.int64)
        lower = np.maximum.reduceat(np.concatenate([unpack(p[k + 1]) for p in parts])[order], starts)
        head = order[starts]  # an entry of each n-gram
        own = context[head]
        contexts = int(context.max(initial=-1)) + 1
        few = np.stack([np.bincount(own[n == r], minlength=contexts) for r in range(1, DISCOUNTED + 1)])
        seen = n > 0
        low = np.bincount(own[seen], weights=s.mass(k - 1, lower[seen]), minlength=contexts)
        has_few = few.any(axis=0)
        out = []
        for r, a, b in zip(rows, ends[:-1], ends[1:], strict=True):
            mine = context[a:b]
            heads = mine[np.flatnonzero(np.diff(mine, prepend=-1))]
            more = [*(pack(few[i, heads]) for i in range(DISCOUNTED)), pack(low[heads])] if r["held"] else [pack_flags(has_few[heads])]
            out.append(("answers", bucket, r["chunk"], [pack(n[code[a:b]]), *more], None, None))
        kept = head[seen]
        out.append(("ngrams", bucket, None, [pack(np.diff(columns[0][kept], prepend=0)), *(pack(c[kept]) for c in columns[1:]), pack(n[seen])], None, None))
        hot = np.zeros(contexts, bool)
        hot[context[np.concatenate([unpack_flags(p[k + 2]) for p in parts])]] = True
        if hot.any():
            acc = np.full(len(head), np.uint64(k))
            for c in columns[:-1]:
                acc = mix(acc * _FACTOR + c[head].astype(np.uint64))
            name = np.zeros(contexts, np.int64)
            name[own] = acc.view(np.int64)
            out += [("hot", bucket, int(name[i]), None, few[:, i].tolist(), float(low[i])) for i in np.flatnonzero(hot)]
        return pa.Table.from_batches([_batch(ANSWER, [*out, ("stats", bucket, None, None, _statistics(n), None)])])

    return asked.groupBy("bucket").applyInArrow(solve, ANSWER)


# --- evaluation --------------------------------------------------------------------------------------------------------


def _with_answers(corpus: DataFrame, answers: DataFrame, fn, k: int, plan: Plan, schema: StructType, columns: list[str]) -> DataFrame:
    """fn(row, table, chunk) for each chunk, grown to order k, with the answers of all orders that there are."""
    left = corpus.select(*columns).groupBy("chunk")
    right = answers.select("order", "bucket", "chunk", "parts").groupBy("chunk")
    from pyspark.sql.pandas.types import to_arrow_schema

    none = pa.Table.from_batches([], to_arrow_schema(schema))

    def solve(a: pa.Table, b: pa.Table) -> pa.Table:
        if not a.num_rows:
            return none
        by: dict[int, list[list[bytes]]] = {}
        for r in sorted(b.to_pylist(), key=lambda r: (r["order"], r["bucket"])):
            by.setdefault(r["order"], []).append(r["parts"])
        row = {n: a.column(n)[0].as_py() for n in columns if n != "ids"}
        c = Chunk(row, *(np.concatenate([unpack(p[i]) for p in by[1]]) for i in (0, 1)))
        for j in range(2, k + 1):
            c.grow(j)
            if j in plan.smoothing:
                c.absorb(j, by.get(j, []), plan)
        return fn(row, a, c)

    return left.cogroup(right).applyInArrow(solve, schema)


def probabilities(c: Chunk, s: Smoothing, order: int) -> np.ndarray:
    """The model of the given order at every token, by recursion over the orders below."""
    p = s.unigram(c.n[1])[c.code[1]]
    room = np.full(len(p), s.room)
    for k in range(2, order + 1):
        total = c.totals(k)
        below, room = room, s.room_of(k, total, c.open[k])[c.at[k]]
        n = c.n_at[k]
        seen = s.mass(k, n) / np.maximum(room, 1)
        if c.held:
            at = c.at[k]
            weight = s.weight(k, total[at], c.few[k][:, at], c.low[k][at], below)
            p = np.where(n > 0, seen, weight * p)
        else:
            p = seen  # a training text's n-grams are all known
    return p


@dataclass
class KatzModel:
    """The stored tables by order, and what all their readers need."""

    order: int
    tables: dict[int, DataFrame]
    corpus: DataFrame
    plan: Plan

    @property
    def smoothing(self) -> Smoothing:
        return Smoothing(self.plan.smoothing)

    def answers(self) -> DataFrame:
        out = None
        for k, t in self.tables.items():
            one = t.filter("part = 'answers'").select(F.lit(k).alias("order"), "bucket", "chunk", "parts")
            out = one if out is None else out.unionByName(one)
        return out


def _counts(table: DataFrame) -> list[int]:
    """Counts of counts, tokens and types of an order."""
    n = DISCOUNTED + 3
    got = table.filter("part = 'stats'").agg(*(F.coalesce(F.sum(F.element_at("stats", i + 1)), F.lit(0)) for i in range(n))).first()
    return [int(x) for x in got]


def _hot(table: DataFrame) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Sums of the contexts that are dealt out by their words (at most MOST_BUCKETS rows), by hash."""
    sums = [F.sum(F.element_at("stats", i + 1)).alias(f"n{i}") for i in range(DISCOUNTED)]
    rows = sorted(((int(np.int64(r[0]).view(np.uint64)), r) for r in table.filter("part = 'hot'").groupBy("chunk").agg(*sums, F.sum("low").alias("low")).collect()), key=lambda x: x[0])
    return np.array([h for h, _ in rows], np.uint64), np.array([r[1:-1] for _, r in rows], np.int64).reshape(-1, DISCOUNTED).T, np.array([r[-1] for _, r in rows])


def fit(docs: DataFrame, id_col: str, text_col: str, held_col: str, order: int = 3, chunk_tokens: int = CHUNK_TOKENS, bucket_tokens: int = BUCKET_TOKENS) -> KatzModel:
    """Counts the n-grams of the rows that are not held out, order by order, into stored tables."""
    held = F.coalesce(F.col(held_col), F.lit(False))
    packed = materialise(pack_corpus(docs.select(F.col(id_col), F.col(text_col), held.alias(held_col)), id_col, text_col, held_col, chunk_tokens), "katz-packed")
    tokens = packed.agg(F.sum("n_tokens")).first()[0] or 0
    share = max(bucket_tokens, tokens // MOST_BUCKETS)
    plan = Plan(max(1, int(tokens // share).bit_length()), share)
    tables = {1: materialise(answer_words(ask_words(packed, plan.bits), plan.bits), "katz-order-1", partition_by="part")}
    corpus = materialise_bucketed(packed.drop("vocabulary"), "katz-chunks", "chunk")  # the words have their numbers now
    drop_table(packed)
    plan.smoothing[1] = _counts(tables[1])
    model = KatzModel(order, tables, corpus, plan)
    for k in range(2, order + 1):
        tables[k] = materialise(answer_ngrams(ask_ngrams(corpus, model.answers(), k, plan), k, plan), f"katz-order-{k}", partition_by="part")
        plan.hot[k] = _hot(tables[k])
        plan.smoothing[k] = _counts(tables[k])
    return model


def score(model: KatzModel, id_field, held_col: str) -> DataFrame:
    """id, held_col, n_tokens, n_known, train_tokens, base_score and score of every row of the corpus that the model was made with."""
    out = StructType([id_field, *StructType.fromDDL(f"{held_col} boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double").fields])
    s, order = model.smoothing, model.order

    def fn(row: dict, t: pa.Table, c: Chunk) -> pa.Table:
        docs_n = len(c.lengths)
        doc = np.repeat(np.arange(docs_n), c.lengths)
        add = lambda x: np.bincount(doc, weights=x, minlength=docs_n)
        n = c.n[1][c.code[1]]
        p = np.log10(np.maximum(probabilities(c, s, order), 1e-300))
        columns = [pa.array(np.full(docs_n, c.held)), pa.array(c.lengths), pa.array(add(n > 0).astype(np.int64)), pa.array(np.full(docs_n, s.tokens, np.int64)), pa.array(add(s.base(n))), pa.array(add(p))]
        return pa.table([t.column("ids").combine_chunks().flatten(), *columns], names=out.names)

    return _with_answers(model.corpus, model.answers(), fn, order, model.plan, out, [*_STATE, "ids"])


def katz_scores(docs: DataFrame, id_col: str, text_col: str, held_col: str, order: int = 3, **sizes: int) -> DataFrame:
    """Learns from the rows that are not held out and scores all rows with the model of the given order."""
    return score(fit(docs, id_col, text_col, held_col, order, **sizes), docs.schema[id_col], held_col)


# --- the tables as rows ------------------------------------------------------------------------------------------------


def words_of(model: KatzModel) -> DataFrame:
    """word (hash), number, n and discounted count of every training word."""
    s = model.smoothing

    def run(batches):
        for t in batches:
            for r in t.to_pylist():
                words, number, n = unpack_sorted(r["parts"][0]), unpack(r["parts"][1]), unpack(r["parts"][2])
                yield pa.RecordBatch.from_arrays([pa.array(words.view(np.int64)), pa.array(number), pa.array(n), pa.array(s.mass(1, n))], names=["word", "number", "n", "discounted"])

    return model.tables[1].filter("part = 'ngrams'").select("parts").mapInArrow(run, "word long, number long, n long, discounted double")


def ngrams_of(model: KatzModel, k: int) -> DataFrame:
    """context (array of word numbers), word, n and discounted count of every n-gram of order k > 1."""
    s = model.smoothing

    def run(batches):
        for t in batches:
            for r in t.to_pylist():
                cols = [np.cumsum(unpack(r["parts"][0])), *(unpack(p) for p in r["parts"][1:])]
                n = len(cols[0])
                for lo in range(0, n, 1 << 18):
                    part = [c[lo : lo + (1 << 18)] for c in cols]
                    m = len(part[0])
                    context = pa.ListArray.from_arrays(pa.array(np.arange(m + 1, dtype=np.int32) * (k - 1)), pa.array(np.stack(part[: k - 1], axis=1).ravel()))
                    yield pa.RecordBatch.from_arrays([context, pa.array(part[k - 1]), pa.array(part[k]), pa.array(s.mass(k, part[k]))], names=["context", "word", "n", "discounted"])

    return model.tables[k].filter("part = 'ngrams'").select("parts").mapInArrow(run, "context array<long>, word long, n long, discounted double")


def contexts_of(model: KatzModel, k: int) -> DataFrame:
    """context, total, room (divisor of its discounted counts) and backoff weight of every context of order k > 1."""
    s = model.smoothing
    few = F.count_if(F.col("n") <= DISCOUNTED) > 0 if (s.factor[k] < 1).any() else F.lit(False)
    if k == 2:
        below = words_of(model).select(F.col("number").alias("word"), F.col("discounted").alias("low"))
        joined = ngrams_of(model, k).join(below, "word").withColumn("room_below", F.lit(s.room))
    else:
        below = ngrams_of(model, k - 1).select(F.col("context").alias("short"), "word", F.col("discounted").alias("low"))
        rooms = contexts_of(model, k - 1).select(F.col("context").alias("short"), F.col("room").alias("room_below"))
        joined = ngrams_of(model, k).withColumn("short", F.slice("context", 2, k - 2)).join(below, ["short", "word"]).join(rooms, "short")
    per = joined.groupBy("context").agg(F.sum("n").alias("total"), few.alias("few"), F.sum("discounted").alias("mass"), F.sum("low").alias("low"), F.max("room_below").alias("room_below"))
    per = per.withColumn("room", F.col("total") + F.when(F.col("few"), 0).otherwise(1))
    weight = (1 - F.col("mass") / F.col("room")) / F.greatest(1 - F.col("low") / F.col("room_below"), F.lit(1e-12))
    return per.select("context", "total", "room", weight.alias("weight"))
