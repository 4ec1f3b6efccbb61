"""Mixing sources to target weights: soft domain membership and nonnegative document rates.

A logistic classifier is learned from all of the labelled table; it gives every document posteriors of the domains, rounded to
1 / GRID.  Its features are the shares of the words of a text in hashed buckets, and four measures of the whole text.  A projected-gradient
least-squares fit then finds nonnegative rates whose expected domain token totals match the targets.  The squares are of the gaps relative to their
targets, and a step is scaled by a document's tokens, so documents with equal posteriors keep equal rates: all documents are summed up once, by their
posteriors, and the steps (``max(0, rate - step)``) run over that table, which has at most (GRID + 1)(GRID + 2) / 2 rows however many
documents there are.

Everything on documents is DataFrame and SQL functions; the classifier is trained by Spark's own logistic regression.

Defined results: null and empty texts have no tokens, the posteriors of an empty text and a rate like any other; a text of any length is read whole; a
document with a null id is mixed as well; repeated rows each get a row (with the same number of copies), and a labelled id that repeats is
trained on once; of labels that tie the first domain that holds counts; with fewer than two kinds of labels all posteriors are uniform; targets of an
empty table are met by rates of 1; where the targets can't be met, ``fit_gap`` says by how much of the budget the worst is missed; columns of any
name pass through ``mix``, and where an input has ``mix_rate`` or ``mix_copies`` these keep their names and the new ones get a leading underscore.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import fresh, materialise

#: Domains of the labelled table, by expression on its columns; the first that holds.
DOMAINS = (("toxic", "toxic = 1"), ("poor", "quality = 0"), ("clean", "quality = 1"))
TARGETS = {"clean": 0.88, "poor": 0.04, "toxic": 0.08}
#: So many labelled ids at most are broadcast; more are joined by a shuffle.  Rows of a partition of the labelled texts, which are dealt into at least 16.
BROADCAST_IDS, PART_ROWS, LEAST_PARTS, BUCKETS, GRID = 1_000_000, 1000, 16, 2048, 100
MAX_STEPS, TOLERANCE = 10_000, 1e-6
#: Classes are spelled out character by character: Java looks these up in a table, ranges it tries one after another.
_SEPARATORS = "[" + "".join(f"\\x{c:02X}" for c in range(128) if not chr(c).isalnum()) + "]+"
_CAPITALS, _MARKS = "".join(map(chr, range(ord("A"), ord("Z") + 1))), "#*$%&|<>!"
_MEASURES = ("symbols", "capitals", "fresh_words", "length")


def words_of(text: Column) -> Column:
    """Lower-cased runs of letters and digits; the first or last entry may be empty."""
    return F.split(F.lower(F.coalesce(text, F.lit(""))), _SEPARATORS)


def _tokens(words: Column) -> Column:
    return (F.size(words) - F.when(words[0] == "", 1).otherwise(0) - F.when((F.size(words) > 1) & (F.element_at(words, -1) == ""), 1).otherwise(0)).cast("long")


def _numbers(values: list[float]) -> Column:
    """An array of constants, as one literal."""
    return F.split(F.lit(",".join(repr(float(v)) for v in values)), ",").cast("array<double>")


def measured(docs: DataFrame, text_col: str, keep: list[str]) -> DataFrame:
    """The kept columns with tokens, buckets (an array, from 1) and measures of the whole text."""
    text = F.coalesce(F.col(text_col), F.lit(""))
    # one pass over the text for both counts: what it leaves is short
    signs = F.regexp_replace(text, f"[^{_CAPITALS}{_MARKS}]+", "")
    out = docs.select(*keep, words_of(F.col(text_col)).alias("words"), F.greatest(F.length(text), F.lit(1)).alias("n_chars"), signs.alias("signs"))
    buckets = F.transform("words", lambda w: (F.pmod(F.xxhash64(w), F.lit(BUCKETS)) + 1).cast("int"))
    share = lambda part: F.sqrt(F.least(F.length(F.regexp_replace("signs", f"[^{part}]+", "")) / F.col("n_chars"), F.lit(1.0)))
    return out.select(*keep, _tokens(F.col("words")).alias("tokens"), buckets.alias("buckets"), share(_MARKS).alias("symbols"), share(_CAPITALS).alias("capitals"), (F.size(F.array_distinct("words")) / F.size("words")).alias("fresh_words"), (F.log1p(F.size("words")) / 10).alias("length"))


@dataclass
class MixingModel:
    domains: list[str]
    word_weights: list[list[float]] = field(default_factory=list)  # by domain, by bucket; none: uniform posteriors
    measure_weights: list[list[float]] = field(default_factory=list)
    intercepts: list[float] = field(default_factory=list)
    rates: list[float] = field(default_factory=list)  # by posteriors of the first two domains, (GRID + 1) of the second in a row
    totals: list[float] = field(default_factory=list)
    targets: list[float] = field(default_factory=list)
    gap: float = 0.0

    def posteriors(self, docs: DataFrame, text_col: str, keep: list[str]) -> DataFrame:
        """The kept columns with tokens and the posteriors p_<domain> in GRID-ths (whole numbers that add up to GRID)."""
        whole = measured(docs, text_col, keep)
        others = self.domains[:-1]
        if not self.word_weights:
            return whole.select(*keep, "tokens", *(F.lit(GRID // len(self.domains)).alias("p_" + d) for d in others), F.lit(GRID - GRID // len(self.domains) * len(others)).alias("p_" + self.domains[-1]))
        summed = lambda table: F.aggregate("buckets", F.lit(0.0), lambda acc, b: acc + F.element_at(table, b))
        # scores relative to the last domain's, whose words need no sum then
        ahead = lambda values: np.array(values[:-1]) - np.array(values[-1])
        scores = []
        for name, table, measure_weights, intercept in zip(others, ahead(self.word_weights), ahead(self.measure_weights), ahead(self.intercepts), strict=True):
            words = summed(_numbers(table)) / F.size("buckets")
            rest = sum((F.col(m) * float(w) for m, w in zip(_MEASURES, measure_weights, strict=True)), F.lit(float(intercept)))
            scores.append((words + rest).alias("s_" + name))
        scored = whole.select(*keep, "tokens", *scores)
        score = {d: F.col("s_" + d) for d in others} | {self.domains[-1]: F.lit(0.0)}
        # 1 / sum of exp(other - own): no overflow for the likely ones, 0 for the others
        chance = {own: F.lit(1.0) / sum((F.exp(F.least(F.lit(700.0), score[other] - score[own])) for other in self.domains), F.lit(0.0)) for own in others}
        out = scored.select(*keep, "tokens", *(F.floor(chance[d] * GRID + 0.5).cast("int").alias("p_" + d) for d in others))
        # what rounding up takes too much comes off the last of the rounded ones
        over = F.greatest(sum((F.col("p_" + d) for d in others), F.lit(0)) - GRID, F.lit(0))
        out = out.withColumn("p_" + others[-1], F.col("p_" + others[-1]) - over)
        return out.withColumn("p_" + self.domains[-1], F.lit(GRID) - sum((F.col("p_" + d) for d in others), F.lit(0)))

    def rate(self) -> Column:
        """The fitted rate of a document, by its posteriors."""
        if not self.rates:
            return F.lit(1.0)
        first, second = (F.col("p_" + d) for d in self.domains[:2])
        return F.element_at(_numbers(self.rates), first * (GRID + 1) + second + 1)


def train(docs: DataFrame, labels: DataFrame, id_col: str, text_col: str) -> MixingModel:
    """The classifier, from all labelled ids."""
    from pyspark.ml.classification import LogisticRegression
    from pyspark.ml.feature import CountVectorizerModel, Normalizer, VectorAssembler

    names = [d for d, _ in DOMAINS]
    domain = F.coalesce(*(F.when(F.expr(rule), F.lit(float(i))) for i, (_, rule) in enumerate(DOMAINS)))
    known = labels.select(F.col(id_col).alias("id"), domain.alias("y")).filter("y is not null and id is not null").groupBy("id").agg(F.min("y").alias("y"))
    n = known.count()
    parts = max(LEAST_PARTS, -(-n // PART_ROWS))
    mine = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text"))
    if n <= BROADCAST_IDS:
        mine = mine.join(F.broadcast(known), "id").repartition(parts, "id")
    else:  # texts are dealt out once, for the join and the groups, and not sorted for the join
        mine = mine.repartition(parts, "id").join(known.repartition(parts, "id").hint("shuffle_hash"), "id")
    one = mine.groupBy("id").agg(F.min("y").alias("y"), F.min("text").alias("text"))  # an id that repeats counts once, and has one label
    rows = measured(one, "text", ["y"]).select("y", F.col("buckets").cast("array<string>").alias("names"), *_MEASURES)
    terms = CountVectorizerModel.from_vocabulary([str(i + 1) for i in range(BUCKETS)], "names", "terms")
    shares = Normalizer(p=1.0, inputCol="terms", outputCol="shares")
    x = VectorAssembler(inputCols=["shares", *_MEASURES], outputCol="x").transform(shares.transform(terms.transform(rows)))
    # vectors are made once, not in each pass of the regression; without the names of the features, which every file would hold
    rows = materialise(x.select("y", F.col("x").alias("x", metadata={})), "mix-labelled")
    kinds = [r["y"] for r in rows.groupBy("y").count().collect()]  # a row per domain
    if len(kinds) < 2:
        return MixingModel(names)
    # standardised features: weights of rare buckets are held back by the penalty
    fitted = LogisticRegression(featuresCol="x", labelCol="y", family="multinomial", regParam=0.002, maxIter=20).fit(rows)
    weights, bias = np.zeros((len(names), BUCKETS + len(_MEASURES))), np.full(len(names), -50.0)
    got, cut = fitted.coefficientMatrix.toArray(), fitted.interceptVector.toArray()
    for k in kinds:  # a domain without labels keeps its low intercept
        weights[int(k)], bias[int(k)] = got[int(k)], cut[int(k)]
    return MixingModel(names, weights[:, :BUCKETS].tolist(), weights[:, BUCKETS:].tolist(), bias.tolist())


def fit(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", targets: dict[str, float] | None = None) -> tuple[MixingModel, DataFrame]:
    """The fitted model and the table of all documents' ids, tokens and posteriors."""
    model = train(docs, labels, id_col, text_col)
    rows = materialise(model.posteriors(docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")), "text", ["id"]), "mix-posteriors")
    names = ["p_" + d for d in model.domains]
    cells = rows.groupBy(*names).agg(F.sum("tokens").alias("tokens")).collect()  # at most (GRID + 1)(GRID + 2) / 2 rows
    _fit_rates(model, np.array([[r[n] for n in names] for r in cells], float).reshape(-1, len(names)) / GRID, np.array([r["tokens"] for r in cells], float), targets or TARGETS)
    return model, rows


def _fit_rates(model: MixingModel, p: np.ndarray, tokens: np.ndarray, targets: dict[str, float]) -> None:
    """Projected gradient steps until the domain totals meet the targets, or no step brings them nearer.

    p and tokens: the distinct posteriors and the tokens of all documents that have them.
    """
    budget = float(tokens.sum())
    share = np.array([targets[d] for d in model.domains])
    goal = share / share.sum() * budget
    rate = np.ones(len(tokens))
    look = lambda: (rate * tokens) @ p
    now = look()
    if budget:
        pull = 1 / np.maximum(goal, 1e-9 * budget)  # squares of gaps relative to their targets
        half = np.sqrt(pull)
        gram = (p * tokens[:, None]).T @ p
        size = 1 / np.linalg.eigvalsh(half[:, None] * gram * half[None, :])[-1]  # a step of this size always descends
        for _ in range(MAX_STEPS):
            if np.abs(now - goal).max() <= TOLERANCE * budget:
                break
            before, rate = rate, np.maximum(0.0, rate - size * p @ (pull * (now - goal)))
            now = look()
            if np.abs(rate - before).max(initial=0.0) <= 1e-9:
                break
        model.gap = float(np.abs(now - goal).max() / budget)
        table = np.ones((GRID + 1) ** 2)
        at = np.rint(p * GRID).astype(int)
        table[at[:, 0] * (GRID + 1) + at[:, 1]] = rate
        model.rates = table.tolist()
    model.targets, model.totals = goal.tolist(), now.tolist()


def copies_of(rate: Column, id_col: Column) -> Column:
    """The rate rounded to whole copies so that its mean is kept: the fraction is decided by a hash of the id."""
    draw = F.pmod(F.xxhash64(id_col.cast("string"), F.lit("mixing")), F.lit(1 << 30)) / float(1 << 30)
    return (F.floor(rate) + F.when(draw < rate - F.floor(rate), 1).otherwise(0)).cast("long")


def document_rates(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", targets: dict[str, float] | None = None) -> DataFrame:
    """id, n_tokens, the domains' posteriors, rate, copies and fit_gap (the same in all rows) of every document row."""
    model, rows = fit(docs, labels, id_col, text_col, targets)
    rated = rows.withColumn("rate", model.rate())
    return rated.select(F.col("id").alias(id_col), F.col("tokens").alias("n_tokens"), *((F.col("p_" + d) / GRID).alias("p_" + d) for d in model.domains), "rate", copies_of(F.col("rate"), F.col("id")).alias("copies"), F.lit(model.gap).alias("fit_gap"))


def mix(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", targets: dict[str, float] | None = None) -> DataFrame:
    """The documents with at least one copy, with all their columns, mix_rate and mix_copies; rates are made where the text is, without a join."""
    model, _ = fit(docs, labels, id_col, text_col, targets)
    rate, copies = fresh(docs.columns, "mix_rate", "mix_copies")
    whole = docs.select(F.struct(*(F.col(f"`{c}`") for c in docs.columns)).alias("doc"))  # one column, so no name can clash
    # the row number only stops the filter from moving below the texts' scores, where it would make them once more for each use
    rated = model.posteriors(whole, f"doc.`{text_col}`", ["doc"]).select("doc", model.rate().alias("rate"), F.monotonically_increasing_id().alias("row"))
    out = rated.withColumn("copies", copies_of(F.col("rate"), F.col(f"doc.`{id_col}`"))).filter("copies > 0 and row >= 0")
    return out.select("doc.*", F.col("rate").alias(rate), F.col("copies").alias(copies))
