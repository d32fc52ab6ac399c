"""Operator 6 (native): quality rules by robust multivariate outliers.

Whole texts give word, symbol, line and repetition counts through SQL functions alone. Documents
that pass the base rules give a vector of four transformed rates; for each language and source the
minimum-covariance-determinant estimate of its centre and scatter is found, and documents beyond
``cutoff`` in squared Mahalanobis distance are rejected.

The estimate: of the rows, the share ``KEEP`` whose scatter has the least determinant. Four fixed
starts (medians and median deviations; the half of smallest norm; spatial signs; hyperbolic tangents)
and ``DRAWN`` ones from about six rows each, drawn by a hash of their values, take two concentration
steps, side by side; the one of the least determinant goes on in each group until no group's
determinant falls any more.

All steps are DataFrame operations on a narrow stage table: means, covariances and quantiles by
group are aggregated before the shuffle, and the few estimates are broadcast after their rows are
counted, so that a large group stays in the tasks that hold it. Groups of fewer than ``SMALL``
documents share their language's leftover group, and if that is small too, one common group.

Defined cases: a null text has no word; a document without words fails the base rules; null
language and source are values of their own; repeated rows are judged alike; an empty table gives
an empty result. Scatter never falls below ``FLOORS``, so groups of equal documents reject none.
Windows are compared by 64-bit numbers and, where those agree, by their words.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import WORD, beside, stage_table

SMALL = 50
#: Concentration steps of all starts, and at most of the best one; a fall of the determinant by less
#: than TOLERANCE (of its logarithm) is none.
FIRST_STEPS = 2
MOST_STEPS = 30
TOLERANCE = 1e-4
#: Starts from drawn rows: each is free of outliers, where those are a quarter of a group, about once in six times.
DRAWN = 20
DRAWN_ROWS = 6
#: Accuracy of quantiles, of the best start (exact for groups of up to so many rows) and of all.
RANKS = 10_000
FIRST_RANKS = 500
#: The share of a group that a concentration step keeps.
KEEP = 0.75
#: Least standard deviation of each rate, as transformed: that of the rate itself in a text of 50
#: words, the shortest that passes the base rules. A share of n trials, transformed by the arcsine
#: of its root, has the deviation 1 / (2 sqrt(n)): 50 words for the word length and the symbols, 25
#: lines of two words, 17 windows of three words.
FLOORS = (0.07, 0.07, 0.10, 0.12)
#: Squared distance beyond which a document is rejected: 0.005 % of a normal group lie beyond it
#: (chi-square with 4 degrees of freedom).
CUTOFF = 25.0
#: The median of chi-square with 4 degrees of freedom.
CHI_MEDIAN = 3.3567
DIMS = range(4)
BLANKS = " \t\n\x0b\x0c\r"


def repeat_words(words: Column) -> Column:
    """Words that stand in a 3-word window which occurs twice or more."""
    steps = F.sequence(F.lit(0), F.size(words) - 3)
    windows = F.transform(steps, lambda i: F.xxhash64(words[i], words[i + 1], words[i + 2]))

    def stretch(places: Column) -> Column:
        gaps = F.transform(places, lambda p, j: F.when(j > 0, F.least(p - places[F.greatest(j - 1, F.lit(0))], F.lit(3))).otherwise(F.lit(3)))
        return F.aggregate(gaps, F.lit(0), lambda n, g: n + g)

    def same(x: Column, y: Column) -> Column:
        equal = x["h"] == y["h"]
        for k in range(3):  # words are looked at only where the numbers agree
            equal = equal & (words[x["i"] + k] == words[y["i"] + k])
        return equal

    def covered(windows: Column) -> Column:
        ranked = F.sort_array(F.transform(windows, lambda h, i: F.struct(h.alias("h"), i.alias("i"))))

        def of(ranked: Column) -> Column:
            last = F.size(ranked) - 1
            twin = F.filter(ranked, lambda x, j: (j > 0) & same(x, ranked[F.greatest(j - 1, F.lit(0))]) | (j < last) & same(x, ranked[F.least(j + 1, last)]))
            return _let(F.sort_array(F.transform(twin, lambda x: x["i"])), stretch)

        return _let(ranked, of)

    found = _let(windows, lambda w: F.when(F.size(F.array_distinct(w)) == F.size(w), F.lit(0)).otherwise(covered(w)))
    return F.when(F.size(words) < 4, F.lit(0)).otherwise(found).cast("long")


def _let(value: Column, body) -> Column:
    """``body`` of a value that is worked out once for each row."""
    return F.transform(F.array(value), body)[0]


def text_statistics(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", lang: str = "lang", source: str = "source") -> DataFrame:
    """doc_id, lang, source, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, n_lines."""
    own = docs.select(F.col(doc_id).alias("doc_id"), F.col(lang).alias("lang"), F.col(source).alias("source"), F.coalesce(F.col(text).cast("string"), F.lit("")).alias("text"))
    own = own.withColumn("words", F.regexp_extract_all("text", F.lit(WORD), F.lit(0)))
    own = own.withColumn("lines", F.filter(F.split("text", "\n"), lambda s: F.btrim(s, F.lit(BLANKS)) != ""))
    return own.select(
        "doc_id", "lang", "source",
        F.size("words").cast("long").alias("n_words"),
        F.length(F.array_join("words", "")).cast("long").alias("word_chars"),
        F.length(F.regexp_replace("text", r"[^#*$%&|<>]+", "")).cast("long").alias("n_symbols"),
        (F.size("lines") - F.size(F.array_distinct("lines"))).cast("long").alias("n_dup_lines"),
        repeat_words(F.col("words")).alias("n_repeat_words"),
        F.size("lines").cast("long").alias("n_lines"),
    )


def transformed() -> list[Column]:
    """The four rates: log mean word length; symbols, repeated lines and repeated words, each as
    the arcsine of the root of its share, which evens out the variance of shares."""
    words, chars, lines = (F.greatest(F.col(c), F.lit(1)).cast("double") for c in ("n_words", "word_chars", "n_lines"))

    def share(part: str, of: Column) -> Column:
        return F.asin(F.sqrt(F.least(F.col(part) / of, F.lit(1.0))))

    return [F.log(chars / words), share("n_symbols", chars), share("n_dup_lines", lines), share("n_repeat_words", words)]


def _grouped(stats: DataFrame) -> DataFrame:
    """Adds ``grp``: language and source, or a wider group where those have few documents."""

    def named(c: str) -> Column:
        return F.when(F.col(c).isNull(), F.lit("-")).otherwise(F.concat(F.lit("+"), F.col(c).cast("string")))

    narrow, wide = F.concat_ws("\x01", named("lang"), named("source")), named("lang")
    stats = stats.withColumn("narrow", narrow).withColumn("wide", wide)
    usable = stats.where(~F.col("base_failed"))
    counts = usable.groupBy("narrow", "wide").agg(F.count(F.lit(1)).alias("n"))
    few = counts.where(F.col("n") < SMALL).groupBy("wide").agg(F.sum("n").alias("n_few"))
    chosen = counts.join(few, "wide", "left").select(
        "narrow", F.when(F.col("n") >= SMALL, F.col("narrow")).when(F.col("n_few") >= SMALL, F.col("wide")).otherwise(F.lit("*")).alias("grp")
    )
    return beside(stats, stage_table(chosen, "groups"), "narrow", "left").drop("narrow", "wide")


def _with_factor(estimate: DataFrame) -> DataFrame:
    """Adds the triangular factor of the scatter, f00..f33, one column after the other."""
    for i in DIMS:
        for j in range(i + 1):
            rest = F.col(f"v{j}{i}")
            for k in range(j):
                rest = rest - F.col(f"f{i}{k}") * F.col(f"f{j}{k}")
            estimate = estimate.withColumn(f"f{i}{j}", F.sqrt(F.greatest(rest, F.lit(1e-9))) if i == j else rest / F.col(f"f{j}{j}"))
    return estimate.drop(*[f"v{i}{j}" for i in DIMS for j in range(i, 4)])


def squared_distance() -> Column:
    """Mahalanobis distance of x0..x3 from m0..m3, by the triangular factor of the scatter."""
    solved: list[Column] = []
    for i in DIMS:
        rest = F.col(f"x{i}") - F.col(f"m{i}")
        for k in range(i):
            rest = rest - F.col(f"f{i}{k}") * solved[k]
        solved.append(rest / F.col(f"f{i}{i}"))
    return sum((z * z for z in solved), F.lit(0.0))


def _scatter() -> list[Column]:
    """Centre and scatter of the rows at hand, the scatter with its floors."""
    return [F.avg(f"x{i}").alias(f"m{i}") for i in DIMS] + _spread_of([f"x{i}" for i in DIMS])


def _spread_of(names: list[str], scales: list[Column] | None = None) -> list[Column]:
    """v00..v33: the covariances of four columns, scaled back, with the floors."""
    out = []
    for i in DIMS:
        for j in range(i, 4):
            v = F.covar_pop(names[i], names[j])
            v = v * scales[i] * scales[j] if scales is not None else v
            out.append((v + F.lit(FLOORS[i] ** 2 if i == j else 0.0)).alias(f"v{i}{j}"))
    return out


FACTOR = [f"f{i}{j}" for i in DIMS for j in range(i + 1)]
ESTIMATE = [*[f"m{i}" for i in DIMS], *FACTOR]


def _log_determinant() -> Column:
    return sum((2 * F.log(f"f{i}{i}") for i in DIMS), F.lit(0.0))


def starts(points: DataFrame) -> DataFrame:
    """(grp, start, m*, f*): four first estimates of each group."""
    middle = points.groupBy("grp").agg(*[F.percentile_approx(f"x{i}", 0.5, RANKS).alias(f"m{i}") for i in DIMS])
    middle = stage_table(middle, "mcd")
    spread = beside(points, middle, "grp").groupBy("grp").agg(*[(1.4826 * F.percentile_approx(F.abs(F.col(f"x{i}") - F.col(f"m{i}")), 0.5, RANKS)).alias(f"s{i}") for i in DIMS])
    scales = [F.sqrt(F.col(f"s{i}") ** 2 + F.lit(FLOORS[i] ** 2)).alias(f"s{i}") for i in DIMS]
    middle = stage_table(middle.join(spread, "grp").select("grp", *[f"m{i}" for i in DIMS], *scales), "mcd")
    z = [((F.col(f"x{i}") - F.col(f"m{i}")) / F.col(f"s{i}")).alias(f"z{i}") for i in DIMS]
    scaled = beside(points, middle, "grp").select("grp", *[f"x{i}" for i in DIMS], *[f"m{i}" for i in DIMS], *[f"s{i}" for i in DIMS], *z)
    scaled = scaled.withColumn("norm", F.sqrt(sum((F.col(f"z{i}") * F.col(f"z{i}") for i in DIMS), F.lit(0.0))))
    norms = stage_table(scaled.groupBy("grp").agg(F.percentile_approx("norm", 0.5, RANKS).alias("half")), "mcd")
    each = beside(scaled, norms, "grp").withColumns({
        **{f"sign{i}": F.col(f"z{i}") / F.greatest(F.col("norm"), F.lit(1e-9)) for i in DIMS}, **{f"tanh{i}": F.tanh(f"z{i}") for i in DIMS},
        **{f"near{i}": F.when(F.col("norm") <= F.col("half"), F.col(f"x{i}")) for i in DIMS},
    })
    own = [F.first(f"m{i}").alias(f"m{i}") for i in DIMS]
    back = [F.first(f"s{i}") for i in DIMS]
    plain = [(F.first(f"s{i}") ** 2 if i == j else F.lit(0.0)).alias(f"v{i}{j}") for i in DIMS for j in range(i, 4)]
    kinds = [
        [*own, *plain], [*[F.avg(f"near{i}").alias(f"m{i}") for i in DIMS], *_spread_of([f"near{i}" for i in DIMS])],
        [*own, *_spread_of([f"sign{i}" for i in DIMS], back)], [*own, *_spread_of([f"tanh{i}" for i in DIMS], back)],
    ]
    found = each.groupBy("grp").agg(*[F.struct(*kind).alias(f"start{k}") for k, kind in enumerate(kinds)])
    listed = found.select("grp", F.posexplode(F.array(*[f"start{k}" for k in range(len(kinds))])).alias("start", "e")).select("grp", "start", "e.*")
    sizes = stage_table(points.groupBy("grp").agg(F.ceil(F.count(F.lit(1)) / DRAWN_ROWS).alias("nth")), "mcd")
    hits = F.filter(F.sequence(F.lit(0), F.lit(DRAWN - 1)), lambda r: F.pmod(F.xxhash64(r, *[f"x{i}" for i in DIMS]), F.col("nth")) == 0)
    drawn = beside(points, sizes, "grp").withColumn("start", F.explode(hits)).groupBy("grp", (F.col("start") + len(kinds)).alias("start")).agg(*_scatter())
    every = listed.unionByName(drawn)
    return stage_table(_with_factor(every).select("grp", "start", *ESTIMATE), "mcd")


def concentrated(points: DataFrame, estimate: DataFrame, keep: float, ranks: int = RANKS) -> DataFrame:
    """One step: the estimate of the share ``keep`` of the rows that lie nearest by ``estimate``, with
    the logarithm of its determinant."""
    far = beside(points, estimate, "grp").withColumn("d2", squared_distance())
    limit = far.groupBy("grp", "start").agg(F.percentile_approx("d2", keep, ranks).alias("limit"))
    bounded = stage_table(estimate.join(limit, ["grp", "start"]), "mcd")
    near = beside(points, bounded, "grp").where(squared_distance() <= F.col("limit"))
    found = _with_factor(near.groupBy("grp", "start").agg(*_scatter()))
    return stage_table(found.select("grp", "start", *ESTIMATE, _log_determinant().alias("log_det")), "mcd")


def robust_estimates(points: DataFrame, keep: float = KEEP) -> DataFrame:
    """(grp, m*, f*, scale): the estimate of the least determinant found for each group."""
    estimate = starts(points)
    for _ in range(FIRST_STEPS):
        estimate = concentrated(points, estimate.select("grp", "start", *ESTIMATE), keep, FIRST_RANKS)
    row = F.struct("log_det", "start", *ESTIMATE)
    best = stage_table(estimate.groupBy("grp").agg(F.min(row).alias("e")).select("grp", "e.*"), "mcd")
    for _ in range(MOST_STEPS):
        after = concentrated(points, best.select("grp", "start", *ESTIMATE), keep)
        before = best.select("grp", F.col("log_det").alias("old"))
        fallen = after.join(before, "grp").where(F.col("log_det") < F.col("old") - TOLERANCE).drop("old")
        if not fallen.take(1):
            break
        best = stage_table(best.join(fallen.select("grp"), "grp", "left_anti").unionByName(fallen.select(best.columns)), "mcd")
    far = beside(points, best, "grp").withColumn("d2", squared_distance())
    scale = far.groupBy("grp").agg(F.least(F.lit(1.0), F.lit(CHI_MEDIAN) / F.greatest(F.percentile_approx("d2", 0.5, RANKS), F.lit(1e-9))).alias("scale"))
    return stage_table(best.select("grp", *ESTIMATE).join(scale, "grp"), "mcd")


def judge(docs: DataFrame, cutoff: float = CUTOFF, min_words: int = 50, **columns) -> DataFrame:
    """One row for each document: the statistics, base_failed, distance, kept."""
    stats = text_statistics(docs, **columns)
    failed = (F.col("n_words") < min_words) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words"))
    stats = stage_table(stats.withColumn("base_failed", failed), "statistics")
    grouped = _grouped(stats.select("*", *[x.alias(f"x{i}") for i, x in enumerate(transformed())]))
    points = stage_table(grouped, "points")
    estimate = robust_estimates(points.where(~F.col("base_failed")).select("grp", *[f"x{i}" for i in DIMS]))
    judged = beside(points, estimate, "grp", "left").withColumn("distance", squared_distance() * F.col("scale"))
    kept = ~F.col("base_failed") & F.coalesce(F.col("distance") <= F.lit(cutoff), F.lit(True))
    return judged.select(
        "doc_id", "lang", "source", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", kept.alias("kept"),
        F.when(~F.col("base_failed"), F.col("distance")).alias("distance"),
    )


def keep_documents(docs: DataFrame, doc_id: str = "doc_id", **options) -> DataFrame:
    """``docs`` without the documents that the rules reject; rows that share an id go together
    if one of them is kept. A null id is an id like any other."""
    kept = judge(docs, doc_id=doc_id, **options).where("kept").select(F.col("doc_id").alias("__kept_id")).distinct()
    return docs.join(kept, docs[doc_id].eqNullSafe(kept["__kept_id"]), "left_semi")
