"""MinHash near-duplicate detection: one-permutation hashing, optimal densification, banded buckets, star-shaped candidate edges.

A document's set is its distinct word shingles.  One hash of each shingle fills BINS bins with the least hash of each; an empty bin takes the value of the
first filled one in an order of its own.  Documents that agree in a band of ROWS bins share a bucket.  Stars, not pairs, come out of a bucket: edges from its least
member to those with GROUP_FLOOR equal bins; members that the centre rejects are compared with the others of the bucket (LINK_FLOOR).  Components of
these edges are candidate groups.  Inside one, links are decided on the full sets: in one task if it is small, else each member against a centre first, and
what that leaves apart against the whole group, in parts of bounded size.

What can be missed: a pair with a similarity of s shares no bucket with probability (1 - s^ROWS)^(BINS / ROWS), 5e-8 at 0.8, and shows fewer than LINK_FLOOR
equal bins there with one of about 1e-10.  No pair is lost to the choice of a centre or to the size of a group.

Defined results: documents without a word, with null text or null id are linked with nothing and kept; a text of any length is read whole; rows that share an id
count as one document that has the sets of all of them; of a group the least id is kept, and of equal rows with it ``keep_first`` keeps one; an empty table gives an
empty result; ``near_duplicates`` reads id and text only (an id column with the name of a result column is returned as ``doc_<name>``), and ``keep_first`` passes all columns on whatever their names.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import StructField, StructType

from .common import drop_table, fresh, materialise
from .components import connected_components
from .textkernel import Block, blocks, mix

BINS_LOG2, ROWS = 7, 4
#: Equal bins (of 128) that a candidate edge, and a pair within a group, must show; 0.8 gives 102 on average, with a deviation of 4.5.
GROUP_FLOOR, LINK_FLOOR = 64, 72
#: A part of a large group holds about so many documents and shingles.
GROUP_DOCS, GROUP_SHINGLES = 512, 1 << 19
#: So many ids at most are broadcast.
BROADCAST_IDS = 1_000_000
BINS = 1 << BINS_LOG2
BANDS = BINS // ROWS

_order = mix(np.arange(BINS * BINS, dtype=np.uint64) + np.uint64(977)).reshape(BINS, BINS)
#: For each bin, the order in which it looks at the others when it is empty.
_RANK = _order.argsort(axis=1).argsort(axis=1).astype(np.int32)
_SALT = mix(np.arange(BANDS, dtype=np.uint64) + np.uint64(31))


def shingle_sets(block: Block, words: int) -> list[np.ndarray]:
    """Sorted distinct shingle hashes of each document; fewer words than that make one shingle, no words none."""
    h, at = block.shingles(words)
    cut = np.searchsorted(at, block.offsets)
    out = []
    for i in range(block.docs):
        if cut[i + 1] > cut[i]:
            s = np.sort(h[cut[i] : cut[i + 1]])
            keep = np.ones(len(s), dtype=bool)
            np.not_equal(s[1:], s[:-1], out=keep[1:])
            out.append(s[keep])
        else:
            own = block.hash[block.offsets[i] : block.offsets[i + 1]]
            acc = np.uint64(len(own))
            with np.errstate(over="ignore"):
                for x in own:
                    acc = acc * np.uint64(0xD6E8FEB86659FD93) + x
            out.append(mix(np.array([acc])) if len(own) else own)
    return out


def signature(hashes: np.ndarray) -> np.ndarray:
    """One-permutation signature of a sorted set: the least hash of each bin; an empty bin takes that of the first filled one in its own order."""
    lead = hashes >> np.uint64(64 - BINS_LOG2)
    first = np.ones(len(lead), dtype=bool)
    np.not_equal(lead[1:], lead[:-1], out=first[1:])
    filled = lead[first].astype(np.int64)
    out = np.zeros(BINS, dtype=np.uint64)
    out[filled] = hashes[first]
    if len(filled) < BINS:
        empty = np.ones(BINS, dtype=bool)
        empty[filled] = False
        at = np.flatnonzero(empty)
        out[at] = out[filled[_RANK[np.ix_(at, filled)].argmin(axis=1)]]
    return out


def band_keys(sig: np.ndarray) -> np.ndarray:
    acc = _SALT.copy()
    for j in range(ROWS):
        acc = mix(acc ^ sig.reshape(BANDS, ROWS)[:, j])
    return acc


def linked(a: np.ndarray, b: np.ndarray, percent: int) -> bool:
    """100 * intersection >= percent * union, on sorted distinct sets."""
    if len(a) > len(b):
        a, b = b, a
    if 100 * len(a) < percent * len(b):
        return False
    at = np.minimum(np.searchsorted(b, a), len(b) - 1)
    shared = int((b[at] == a).sum())
    return 100 * shared >= percent * (len(a) + len(b) - shared)


def spanning_links(ids: list, sigs: np.ndarray, sets: list[np.ndarray], side: np.ndarray | None, percent: int, floor: int, joined: list | None = None) -> list[tuple]:
    """A spanning forest of the true links of a group: every pair with enough equal bins is decided on the full sets unless its
    ends are joined already.  side: only pairs of different sides count; joined: names of the parts that are joined before."""
    n = len(ids)
    size = np.array([len(s) for s in sets])
    parent = list(range(n))
    if joined is not None:
        head: dict = {}
        parent = [head.setdefault(name, i) for i, name in enumerate(joined)]

    def root(i: int) -> int:
        while parent[i] != i:
            parent[i] = parent[parent[i]]
            i = parent[i]
        return i

    left, right, score = [], [], []
    step = max(1, (1 << 24) // max(1, n * BINS))
    for i in range(0, n, step):
        equal = (sigs[i : i + step, None, :] == sigs[None, :, :]).sum(axis=2)
        a, b = np.nonzero(equal >= floor)
        e = equal[a, b]
        a = a + i
        ok = (a < b) & (100 * np.minimum(size[a], size[b]) >= percent * np.maximum(size[a], size[b]))
        if side is not None:
            ok &= side[a] != side[b]
        left.append(a[ok])
        right.append(b[ok])
        score.append(e[ok])
    a, b, e = np.concatenate(left), np.concatenate(right), np.concatenate(score)
    out = []
    for k in np.argsort(-e, kind="stable"):
        i, j = int(a[k]), int(b[k])
        x, y = root(i), root(j)
        if x != y and linked(sets[i], sets[j], percent):
            parent[max(x, y)] = min(x, y)
            out.append((ids[i], ids[j]))
    return out


def profile(docs: DataFrame, id_col: str, text_col: str, words: int) -> DataFrame:
    """For each document: its set's size, a 128-bit key of the set, band keys and the low bytes of the signature."""
    schema = StructType([docs.schema[id_col], *StructType.fromDDL("n_shingles long, k1 long, k2 long, bands array<long>, sig binary").fields])

    def run(batches):
        for batch in batches:
            n, k1, k2, bands, sigs = [], [], [], [], []
            for b in blocks(batch.column(1)):
                for s in shingle_sets(b, words):
                    n.append(len(s))
                    k1.append(int(mix(s).sum(dtype=np.uint64).view(np.int64)) if len(s) else 0)
                    k2.append(int(mix(s ^ np.uint64(0xA5A5A5A5A5A5A5A5)).sum(dtype=np.uint64).view(np.int64)) if len(s) else 0)
                    if len(s):
                        sig = signature(s)
                        bands.append(band_keys(sig).view(np.int64))
                        sigs.append((mix(sig) & np.uint64(255)).astype(np.uint8).tobytes())
                    else:
                        bands.append(None)
                        sigs.append(None)
            if batch.num_rows:
                columns = [batch.column(0), pa.array(n, pa.int64()), pa.array(k1, pa.int64()), pa.array(k2, pa.int64()), pa.array(bands, pa.list_(pa.int64())), pa.array(sigs, pa.binary())]
                yield pa.RecordBatch.from_arrays(columns, names=schema.names)

    return docs.select(id_col, text_col).mapInArrow(run, schema)


def bucket_links(ids: list, sigs: np.ndarray, rejected: np.ndarray, side: np.ndarray | None, floor: int) -> list[tuple]:
    """A spanning forest of the pairs of a bucket with enough equal bins and a rejected member.  side: only pairs of different sides count."""
    n = len(ids)
    parent = list(range(n))

    def root(i: int) -> int:
        while parent[i] != i:
            parent[i] = parent[parent[i]]
            i = parent[i]
        return i

    again = np.flatnonzero(rejected)
    out = []
    step = max(1, (1 << 24) // max(1, n * BINS))
    for lo in range(0, len(again), step):
        own = again[lo : lo + step]
        near = (sigs[own, None, :] == sigs[None, :, :]).sum(axis=2, dtype=np.uint8) >= floor
        if side is not None:
            near &= side[own, None] != side[None, :]
        for i, j in zip(*np.nonzero(near), strict=True):
            x, y = root(int(own[i])), root(int(j))
            if x != y:
                parent[max(x, y)] = min(x, y)
                p, q = ids[own[i]], ids[j]
                out.append((min(p, q), max(p, q)))
    return out


def star_candidates(reps: DataFrame, floor: int, spent: list[DataFrame]) -> tuple[DataFrame, DataFrame]:
    """Edges from the least member of each bucket to its others, if enough bins of their signatures agree; these, and those of the rejected ones.

    A member that the centre rejects is compared with all others of its bucket (LINK_FLOOR), so two documents that share a bucket and
    could be linked are in one group whatever the centre is.  A bucket of more than GROUP_DOCS members is split into parts, and every
    pair of parts is compared.  spent: gets the tables that the result is made from.
    """
    rows = reps.select("rep", F.explode("bands").alias("key"))
    centre = rows.groupBy("key").agg(F.min("rep").alias("a"), F.count("*").alias("n")).filter("n > 1")
    spokes = rows.join(centre, "key").filter("rep > a")
    edges = spokes.select("a", F.col("rep").alias("b")).distinct()
    sigs = reps.select("rep", "sig")
    both = edges.join(sigs.toDF("a", "sig_a"), "a").join(sigs.toDF("b", "sig_b"), "b").select("a", "b", "sig_a", "sig_b")
    judged = StructType([both.schema["a"], both.schema["b"], *StructType.fromDDL("near boolean").fields])

    def run(batches):
        for t in batches:
            if t.num_rows:
                x, y = (np.frombuffer(b"".join(t.column(i).to_pylist()), np.uint8).reshape(-1, BINS) for i in (2, 3))
                yield pa.RecordBatch.from_arrays([t.column(0), t.column(1), pa.array((x == y).sum(axis=1) >= floor)], names=judged.names)

    star = materialise(both.mapInArrow(run, judged), "near-star")
    near = star.filter("near").select("a", "b")
    far = star.filter("not near").select("a", F.col("b").alias("rep")).distinct()
    # of two members the pair is decided already
    rejected = materialise(spokes.filter("n > 2").join(far, ["a", "rep"]).select("key", "rep", "n"), "near-rejected")
    spent += [star, rejected]
    n_rejected = rejected.count()
    if not n_rejected:
        return near, near
    keys = rejected.select("key", "n").distinct()
    members = rows.join(keys, "key").join(rejected.select("key", "rep", F.lit(True).alias("rejected")), ["key", "rep"], "left")
    members = members.join(sigs, "rep").withColumn("parts", F.ceil(F.col("n") / GROUP_DOCS).cast("int"))
    # small buckets share a task: one that fits a part goes to a slot of about GROUP_DOCS rejected members
    slots = max(1, n_rejected // GROUP_DOCS)
    members = members.select(
        "rep", "key", F.coalesce("rejected", F.lit(False)).alias("rejected"), "sig", F.pmod(F.xxhash64("rep"), F.col("parts")).cast("int").alias("part"),
        F.when(F.col("parts") > 1, F.col("key")).otherwise(F.pmod("key", F.lit(slots))).alias("slot"), F.explode(F.sequence(F.lit(0), F.col("parts") - 1)).alias("other"),
    )
    dealt = members.withColumn("x", F.least("part", "other")).withColumn("y", F.greatest("part", "other")).drop("other")

    def solve(t: pa.Table) -> pa.Table:
        t = t.combine_chunks().sort_by("key")
        ids, keys = t.column("rep").to_pylist(), np.asarray(t.column("key"))
        sigs = np.frombuffer(b"".join(t.column("sig").to_pylist()), np.uint8).reshape(-1, BINS)
        rejected, part = np.array(t.column("rejected").to_pylist()), np.asarray(t.column("part"))
        across = t.column("x")[0].as_py() != t.column("y")[0].as_py()
        cut = [0, *(np.flatnonzero(keys[1:] != keys[:-1]) + 1), len(keys)]
        found = [e for lo, hi in zip(cut[:-1], cut[1:], strict=True) for e in bucket_links(ids[lo:hi], sigs[lo:hi], rejected[lo:hi], part[lo:hi] if across else None, LINK_FLOOR)]
        kind = t.schema.field("rep").type
        return pa.table({"a": pa.array([p for p, _ in found], kind), "b": pa.array([q for _, q in found], kind)})

    return near, near.unionByName(dealt.groupBy("slot", "x", "y").applyInArrow(solve, near.schema)).distinct()


def with_sets(rows: DataFrame, docs: DataFrame, id_col: str, text_col: str, words: int, spent: list[DataFrame]) -> DataFrame:
    """rows (rep and others) with shingles, the sorted distinct hashes of each document's set; only their texts are dealt out."""
    source = docs.select(F.col(id_col).alias("rep"), F.col(text_col).alias("text"))
    ids = materialise(rows.select("rep"), "near-ids")
    spent.append(ids)
    if ids.count() <= BROADCAST_IDS:  # few documents are in a group: the others' texts need not be dealt out
        source = source.join(F.broadcast(ids), "rep", "left_semi")
    joined = rows.join(source, "rep").select(*rows.columns, "text")
    schema = StructType([*(joined.schema[c] for c in rows.columns), *StructType.fromDDL("shingles binary").fields])

    def sets(batches):
        for t in batches:
            if t.num_rows:
                own = [s.tobytes() for b in blocks(t.column(len(schema.names) - 1)) for s in shingle_sets(b, words)]
                yield pa.RecordBatch.from_arrays([*t.columns[:-1], pa.array(own, pa.binary())], names=schema.names)

    return joined.mapInArrow(sets, schema)


def _sigs(t: pa.Table) -> np.ndarray:
    return np.frombuffer(b"".join(t.column("sig").to_pylist()), np.uint8).reshape(-1, BINS)


def _sets(t: pa.Table) -> list[np.ndarray]:
    return [np.frombuffer(s, np.uint64) for s in t.column("shingles").to_pylist()]


def class_links(docs: DataFrame, reps: DataFrame, groups: DataFrame, star: DataFrame, id_col: str, text_col: str, words: int, percent: int, spent: list[DataFrame]) -> DataFrame:
    """Links of every candidate group that join all documents which true links join, decided on full sets.

    A group of at most GROUP_DOCS documents and GROUP_SHINGLES shingles is one task.  In a larger one each member is first held against one centre
    of a star of its own, which joins nearly all of a group of true copies.  Members outside the largest part that this leaves are compared
    with all documents of the group, in pairs of parts of bounded size; those inside it are joined already.
    """
    known = reps.join(groups, reps["rep"] == groups["node"]).select("rep", "sig", "n_shingles", "component")
    parts = known.groupBy("component").agg(F.ceil(F.greatest(F.count("*") / F.lit(GROUP_DOCS), F.sum("n_shingles") / F.lit(float(GROUP_SHINGLES)))).cast("int").alias("parts"))
    parts = materialise(parts, "near-parts")  # plain tables: joins with them can split the rows of a large group
    known = materialise(known.join(parts, "component"), "near-groups")
    spent += [parts, known]
    kind = reps.schema["rep"].dataType
    link = StructType([StructField("a", kind), StructField("b", kind)])
    pairs = lambda found, t: pa.table({"a": pa.array([p for p, _ in found], t.schema.field("rep").type), "b": pa.array([q for _, q in found], t.schema.field("rep").type)})

    def whole(t: pa.Table) -> pa.Table:
        t = t.combine_chunks()
        return pairs(spanning_links(t.column("rep").to_pylist(), _sigs(t), _sets(t), None, percent, LINK_FLOOR), t)

    small = with_sets(known.filter("parts <= 1").select("rep", "component", "sig"), docs, id_col, text_col, words, spent)
    links = small.groupBy("component").applyInArrow(whole, link)
    large = known.filter("parts > 1")
    if not large.limit(1).count():
        return links

    # a spoke for each member: its least centre; centres of many go to a slot for each GROUP_DOCS members
    spokes = star.join(large.select(F.col("rep").alias("b"), "n_shingles"), "b").groupBy("b", "n_shingles").agg(F.min("a").alias("centre"))
    slots = spokes.groupBy("centre").agg(F.ceil(F.greatest(F.count("*") / F.lit(GROUP_DOCS), F.sum("n_shingles") / F.lit(float(GROUP_SHINGLES)))).cast("int").alias("slots"))
    members = spokes.join(slots, "centre").select(F.col("b").alias("rep"), "centre", F.pmod(F.xxhash64("b"), "slots").cast("int").alias("slot"))
    centres = slots.select(F.col("centre").alias("rep"), "centre", F.explode(F.sequence(F.lit(0), F.col("slots") - 1)).alias("slot"))
    sets = materialise(with_sets(large.select("rep", "component", "sig", "n_shingles", "parts"), docs, id_col, text_col, words, spent), "near-sets")
    spent.append(sets)

    def held(t: pa.Table) -> pa.Table:
        t = t.combine_chunks()
        ids, own, centre = t.column("rep").to_pylist(), _sets(t), t.column("centre")[0].as_py()
        at = ids.index(centre)
        return pairs([(centre, i) for i, s in zip(ids, own, strict=True) if i != centre and linked(own[at], s, percent)], t)

    first = members.unionByName(centres).join(sets.select("rep", "shingles"), "rep").groupBy("centre", "slot").applyInArrow(held, link)
    first = materialise(first, "near-spokes")
    joined = connected_components(first)
    spent += [first, joined]
    named = sets.join(joined.toDF("node", "held_by"), F.col("rep") == F.col("node"), "left").withColumn("joined", F.coalesce("held_by", "rep")).drop("node", "held_by")
    sizes = named.groupBy("component", "joined").agg(F.count("*").alias("n"))
    main = materialise(sizes.groupBy("component").agg(F.max_by("joined", F.struct("n", "joined")).alias("main")), "near-main")
    named = named.join(main, "component").withColumn("loose", F.col("joined") != F.col("main"))
    share = named.filter("loose").groupBy("component").agg(F.ceil(F.greatest(F.count("*") / F.lit(GROUP_DOCS), F.sum("n_shingles") / F.lit(float(GROUP_SHINGLES)))).cast("int").alias("loose_parts"))
    share = materialise(share, "near-share")
    spent += [main, share]
    named = named.join(share, "component")  # groups with nothing loose are done
    spread = lambda n: F.explode(F.sequence(F.lit(0), F.col(n) - 1))
    columns = ["rep", "component", "sig", "shingles", "joined"]
    left = named.filter("loose").select(*columns, F.lit(True).alias("loose"), F.pmod(F.xxhash64("rep"), "loose_parts").cast("int").alias("x"), spread("parts").alias("y"))
    right = named.select(*columns, F.lit(False).alias("loose"), spread("loose_parts").alias("x"), F.pmod(F.xxhash64("rep"), "parts").cast("int").alias("y"))

    def across(t: pa.Table) -> pa.Table:
        t = t.combine_chunks()
        mark = np.array(t.column("loose").to_pylist())
        return pairs(spanning_links(t.column("rep").to_pylist(), _sigs(t), _sets(t), mark, percent, LINK_FLOOR, t.column("joined").to_pylist()), t)

    return links.unionByName(first).unionByName(left.unionByName(right).groupBy("component", "x", "y").applyInArrow(across, link))


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", words: int = 5, percent: int = 80) -> DataFrame:
    """One row per document row: id, n_shingles, component_id, kept.

    1. Documents with equal shingle sets form a class, which its least id stands for; copies never meet again.
    2. Representatives are bucketed by bands of their one-permutation signatures; a bucket gives a star of candidate edges, and members
       that its centre rejects are compared with all others of the bucket.
    3. Components of the candidate edges are groups; documents of a group that no confirmed link joins yet are compared on full sets (in bounded parts).
    4. Components of the confirmed links give component_id.
    """
    made = ("n_shingles", "component_id", "kept")
    named_id = f"doc_{id_col}" if id_col in made else id_col
    docs, id_col, text_col = docs.select(F.col(id_col).alias("doc"), F.col(text_col).alias("text")), "doc", "text"
    base = materialise(profile(docs, id_col, text_col, words), "near-profile")
    key = ["k1", "k2", "n_shingles"]
    classes = base.filter((F.col("n_shingles") > 0) & F.col(id_col).isNotNull()).groupBy(*key).agg(F.min(id_col).alias("rep"))
    reps = materialise(base.join(classes.withColumnRenamed("rep", id_col), [*key, id_col]).select(F.col(id_col).alias("rep"), "n_shingles", "bands", "sig"), "near-classes")
    spent: list[DataFrame] = []
    star, edges = star_candidates(reps, GROUP_FLOOR, spent)
    near = connected_components(edges)
    heads = near.select(F.col("component").alias("node"), "component").distinct()
    found = connected_components(class_links(docs, reps, near.unionByName(heads), star, id_col, text_col, words, percent, spent))
    for used in (*spent, near, reps):
        drop_table(used)
    named = classes.join(found, classes["rep"] == found["node"], "left").select(*key, F.coalesce("component", "rep").alias("component_id"))
    named = materialise(named, "near-named")  # a plain table: a join with it can split the rows of a class of very many copies
    out = base.select(id_col, *key).join(named, key, "left")
    component = F.coalesce("component_id", id_col)
    return out.select(F.col(id_col).alias(named_id), "n_shingles", component.alias("component_id"), F.coalesce(F.col(id_col) == component, F.lit(True)).alias("kept"))


def keep_first(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", words: int = 5, percent: int = 80) -> DataFrame:
    """One document of each group, with all its columns; of rows that share an id one stays."""
    (own,) = fresh(docs.columns, "gone")
    decided = materialise(near_duplicates(docs.select(F.col(id_col).alias("doc"), F.col(text_col).alias("text")), "doc", "text", words, percent).select(F.col("doc").alias(own), "kept"), "near-kept")
    repeated = bool(decided.filter(F.col("kept") & F.col(own).isNotNull()).groupBy(own).count().filter("count > 1").limit(1).count())
    gone = decided.filter("not kept").select(own).distinct()
    if gone.count() <= BROADCAST_IDS:
        gone = F.broadcast(gone)
    out = docs.join(gone, docs[id_col] == F.col(own), "left_anti")
    if repeated:
        null_id = out.filter(F.col(id_col).isNull())
        out = out.filter(F.col(id_col).isNotNull()).dropDuplicates([id_col]).unionByName(null_id)
    return out
