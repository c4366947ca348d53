"""Quality rules: base statistics of every text and robust multivariate outliers.

The statistics (words, characters, symbols, repeated lines, words in repeated windows)
are transformed to a vector per document.  Per language and source, the minimum-
covariance-determinant estimate is searched for from ``STARTS`` starts: coordinate medians
with median absolute deviations, and the moments of small random subsets.  From each,
concentration steps keep the ``CORE`` share of documents with the smallest distances and
take their mean and covariance, until no group's determinant falls any more; of each
group's results the one with the smallest determinant stays.  A step is one pass: moments
are summed up by group and by distance on a grid, and the nearest sums make the core.  A document is rejected
when its squared Mahalanobis distance exceeds ``CUTOFF``; before, distances are scaled so
that the group's median and its number of rows stand where a normal sample in its varying
statistics has them.

DataFrame functions only.  Groups are aggregated, never gathered: medians and quantiles
are exact over values rounded to a grid, so that their state is bounded, and Cholesky
factors are column expressions.  All starts of all groups advance in the same jobs.  A
group is estimated on its own if it holds at least ``MIN_ROWS`` rows, whatever the size of
the table; smaller ones are pooled by language, and small pools together.  Parameters
reach their rows by the skew-safe ``lookup``.

Defined cases: a null text has no word and fails the base rules; null language and
source are groups of their own; texts that fail the base rules are left out of the
estimates; variances have floors (``FLOORS``) near rounding noise, so constant statistics
and groups of one row work, and a value off a constant statistic is an outlier; shares up
to ``SLACK`` count as none; ties in distance are kept together; repeated rows count each
and share a verdict; a very long text is one row, so it must fit into a task; columns other
than doc_id, text, lang and source are only carried, whatever their names; an empty table
gives no rows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ._base import aliased, lookup, materialise, table

SPACES = " \t\n\x0b\x0c\r"
SYMBOLS = "#*$%&|<>"
MIN_WORDS = 50
MAX_REPEAT_PERCENT = 50
WINDOW = 3

CORE = 0.75
STARTS = 3
#: Expected rows of a random start.
SUBSET = 40
#: Concentration ends when the logarithm of no determinant fell by more than SETTLED, at the latest after MOST_STEPS.
SETTLED = 0.01
MOST_STEPS = 30
MIN_ROWS = 100
GRID = 64
#: Smallest standard deviations of the transformed statistics, in the order of ``vector``; near rounding noise.
FLOORS = (1e-3, 1e-3, 1e-3, 1e-3, 1e-3)
DIMS = len(FLOORS)
#: Percent of symbols, repeated lines and repeated words that are no oddity: where most documents have none, any more is an outlier.
SLACK = (5, 10, 10)
# Fixed values of the chi-square distribution with 1 to 5 degrees of freedom: medians and 0.999 quantiles.
CHI2_MEDIAN = (0.45494, 1.38629, 2.36597, 3.35669, 4.35146)
CHI2_FAR = (10.82757, 13.81551, 16.26624, 18.46683, 20.51501)
CUTOFF = CHI2_FAR[-1]


def with_statistics(docs: DataFrame) -> DataFrame:
    """``docs`` with n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words and n_lines (lines with a word)."""
    blank = F.translate("__text", SPACES[1:], " " * 5)
    lines = F.filter(F.split("__text", "\n"), lambda x: F.translate(x, SPACES, "") != "")
    rows = docs.withColumn("__text", F.coalesce("text", F.lit("")))
    rows = rows.withColumns({
        "__words": F.array_remove(F.split(blank, " "), ""),
        "__lines": lines,
        "word_chars": F.char_length(F.translate("__text", SPACES, "")).cast("long"),
        "n_symbols": (F.char_length("__text") - F.char_length(F.translate("__text", SYMBOLS, ""))).cast("long"),
    })
    rows = rows.withColumns({
        "n_words": F.size("__words").cast("long"),
        "n_lines": F.size("__lines").cast("long"),
        "n_dup_lines": (F.size("__lines") - F.size(F.array_distinct("__lines"))).cast("long"),
        # 64-bit hashes stand for the windows; within one text their collisions are negligible.
        "__windows": F.when(F.size("__words") < WINDOW, F.array().cast("array<bigint>")).otherwise(
            F.transform(F.sequence(F.lit(0), F.size("__words") - WINDOW), lambda i: F.xxhash64(*[F.get("__words", i + k) for k in range(WINDOW)]))
        ),
    })
    rows = rows.drop("__words", "__lines", "__text")
    # Equal windows are neighbours once sorted; texts without a repeat skip the sort.
    repeats = F.size(F.array_distinct("__windows")) < F.size("__windows")
    placed = F.sort_array(F.transform("__windows", lambda h, i: F.struct(h.alias("h"), i.alias("i"))))
    rows = rows.withColumn("__sorted", F.when(repeats, placed)).drop("__windows")
    twice = F.filter(
        F.transform("__sorted", lambda x, j: F.when((F.get("__sorted", j + 1)["h"] == x["h"]) | ((j > 0) & (F.get("__sorted", F.greatest(j - 1, F.lit(0)))["h"] == x["h"])), x["i"])),
        lambda i: i.isNotNull(),
    )
    rows = rows.withColumn("__at", F.sort_array(twice)).drop("__sorted")
    covered = F.aggregate(F.transform("__at", lambda i, j: F.least(F.lit(WINDOW), F.coalesce(F.get("__at", j + 1) - i, F.lit(WINDOW)))), F.lit(0), lambda a, b: a + b)
    return rows.withColumn("n_repeat_words", F.coalesce(covered, F.lit(0)).cast("long")).drop("__at")


def base_failed(n_words: str = "n_words", n_repeat_words: str = "n_repeat_words") -> Column:
    return (F.col(n_words) < MIN_WORDS) | (100 * F.col(n_repeat_words) > MAX_REPEAT_PERCENT * F.col(n_words))


def vector() -> list[Column]:
    """The transformed statistics: word length, shares of symbols, repeated lines and repeated words, and length, on log scales."""
    words, chars, lines = (F.greatest(F.lit(1), F.col(c)) for c in ("n_words", "word_chars", "n_lines"))
    over = [F.greatest(F.lit(0.0), 100 * F.col(c) / of - slack) for c, of, slack in zip(("n_symbols", "n_dup_lines", "n_repeat_words"), (chars, lines, words), SLACK)]
    return [
        F.log(F.greatest(F.lit(1), F.col("word_chars")) / words),
        *[F.log1p(c) for c in over],
        F.log1p(F.col("n_words").cast("double")),
    ]


def _tag(name: str) -> Column:
    return F.when(F.col(name).isNull(), "0").otherwise(F.concat(F.lit("1"), F.col(name)))


def grouped(rows: DataFrame) -> DataFrame:
    """Adds ``g``, the group whose estimate a row is held against; the estimable groups are counted over rows that pass the base rules."""
    rows = rows.withColumn("__lang", _tag("lang")).withColumn("__pair", F.concat(F.length("__lang"), F.lit(":"), "__lang", _tag("source")))
    counts = materialise(rows.groupBy("__lang", "__pair").agg(F.count("*").alias("n_rows"), F.sum((~F.col("base_failed")).cast("long")).alias("n")), "rules-counts")
    pools = counts.where(F.col("n") < MIN_ROWS).groupBy("__lang").agg(F.sum("n").alias("pool"))
    named = counts.join(pools, "__lang", "left").select(
        "__pair",
        "n_rows",
        F.when(F.col("n") >= MIN_ROWS, F.concat(F.lit("p"), "__pair")).when(F.col("pool") >= MIN_ROWS, F.concat(F.lit("l"), "__lang")).otherwise("rest").alias("g"),
    )
    return lookup(rows, materialise(named, "rules-groups"), ["__pair"], _spread()).drop("__lang", "__pair")


def _spread() -> Column:
    return F.xxhash64("doc_id", *X)


X = [f"x{j}" for j in range(DIMS)]


def _on_grid(c: Column) -> Column:
    return F.round(c * GRID) / GRID


def _median(c: Column, q: float = 0.5) -> Column:
    return F.percentile(_on_grid(c), q)


def _with_distance(rows: DataFrame, params: DataFrame, total: int | None = None) -> DataFrame:
    """Rows with d2, the squared Mahalanobis distance: w** whitens the deviations from m*."""
    held = lookup(rows, params, ["g"], _spread(), total)
    z = [sum((F.col(f"w{i}{k}") * (F.col(X[k]) - F.col(f"m{k}")) for k in range(i + 1)), F.lit(0.0)) for i in range(DIMS)]
    # Distances lie on a logarithmic grid of bounded size.
    held = held.withColumn("d2", sum((F.pow(c, F.lit(2.0)) for c in z), F.lit(0.0)))
    return held.withColumn("step", F.floor(F.log1p(F.least(F.col("d2"), F.lit(1e12))) * GRID))


MOMENTS = ["n", *[f"s{i}" for i in range(DIMS)], *[f"c{i}{k}" for i in range(DIMS) for k in range(i + 1)]]


def _moments(rows: DataFrame, *by: str) -> DataFrame:
    """Counts, sums and sums of products per group."""
    return rows.groupBy(*by).agg(
        F.count("*").alias("n"),
        *[F.sum(c).alias(f"s{i}") for i, c in enumerate(X)],
        *[F.sum(F.col(X[i]) * F.col(X[k])).alias(f"c{i}{k}") for i in range(DIMS) for k in range(i + 1)],
    )


def _concentrated(rows: DataFrame, params: DataFrame, total: int) -> DataFrame:
    """Parameters of the core that the given parameters choose in each group."""
    # At most one row for each group and step of the distance grid, however many rows there are.
    bins = _moments(_with_distance(rows, params, total).where(F.col("step").isNotNull()), "g", "step")
    whole = W.partitionBy("g")
    nearer = F.coalesce(F.sum("n").over(whole.orderBy("step").rowsBetween(W.unboundedPreceding, -1)), F.lit(0))
    core = bins.withColumn("nearer", nearer).withColumn("all", F.sum("n").over(whole)).where(F.col("nearer") < CORE * F.col("all"))
    sums = core.groupBy("g").agg(*[F.sum(c).alias(c) for c in MOMENTS])
    return _factor(params.select("g", "n_rows", F.least("was", "logdet").alias("was")).join(sums, "g"))


#: was: the smallest logarithm of a determinant before these parameters.
PARAMS = ["df", "was", "logdet", *[f"m{i}" for i in range(DIMS)], *[f"w{i}{k}" for i in range(DIMS) for k in range(i + 1)]]


def _factor(sums: DataFrame) -> DataFrame:
    """Mean, inverse Cholesky factor and determinant per group (g, n_rows, was) from its moments; floors take effect only where a variance lies below them."""
    out, varies, logdet = sums, [], F.lit(0.0)
    for i in range(DIMS):
        out = out.withColumn(f"m{i}", F.col(f"s{i}") / F.col("n"))
    for i in range(DIMS):
        for k in range(i + 1):
            c = F.col(f"c{i}{k}") / F.col("n") - F.col(f"m{i}") * F.col(f"m{k}")
            if i == k:
                varies.append(F.when(c > FLOORS[i] ** 2, 1).otherwise(0))
                c = F.greatest(c, F.lit(FLOORS[i] ** 2))
            for j in range(k):
                c = c - F.col(f"l{i}{j}") * F.col(f"l{k}{j}")
            c = F.sqrt(F.greatest(c, F.lit(1e-9))) if i == k else c / F.col(f"l{k}{k}")
            out = out.withColumn(f"l{i}{k}", c)
        logdet = logdet + 2 * F.log(F.col(f"l{i}{i}"))
        for k in range(i + 1):
            inverse = F.lit(1.0) if i == k else -sum((F.col(f"l{i}{j}") * F.col(f"w{j}{k}") for j in range(k, i)), F.lit(0.0))
            out = out.withColumn(f"w{i}{k}", inverse / F.col(f"l{i}{i}"))
    return out.withColumn("df", sum(varies, F.lit(0))).withColumn("logdet", logdet).select("g", "n_rows", *PARAMS)


def _starts(base: DataFrame, middle: DataFrame) -> DataFrame:
    """Parameters of every start of every group; g is the start's number before the group's name."""
    mads = lookup(base, middle, ["g"], _spread()).groupBy("g").agg(*[_median(F.abs(F.col(c) - F.col(f"m{i}"))).alias(f"a{i}") for i, c in enumerate(X)])
    scale = [(F.lit(1.0) / F.greatest(F.col(f"a{i}") * 1.4826, F.lit(FLOORS[i]))).alias(f"w{i}{i}") if i == k else F.lit(0.0).alias(f"w{i}{k}") for i in range(DIMS) for k in range(i + 1)]
    plain = middle.join(mads, "g").select(_tried("g", F.lit(0)).alias("g"), "n_rows", F.lit(DIMS).alias("df"), F.lit(float("inf")).alias("was"), F.lit(float("inf")).alias("logdet"), *[f"m{i}" for i in range(DIMS)], *scale)
    known = lookup(base, middle.select("g", "n_rows", "n"), ["g"], _spread())
    drawn = known.withColumn("start", F.explode(F.array(*[F.lit(k) for k in range(1, STARTS)])))
    drawn = drawn.where(F.pmod(F.xxhash64("start", _spread()), F.lit(1 << 30)) * F.col("n") < F.lit(SUBSET << 30)).withColumn("g", _tried("g", F.col("start")))
    sizes = middle.select(F.explode(F.array(*[_tried("g", F.lit(k)) for k in range(1, STARTS)])).alias("g"), "n_rows", F.lit(float("inf")).alias("was"))
    # What a start begins with is no core yet, so its determinant does not count.
    return plain.unionByName(_factor(_moments(drawn, "g").join(sizes, "g")).withColumn("logdet", F.lit(float("inf"))))


def _tried(group: str, start: Column) -> Column:
    return F.concat(start.cast("string"), F.lit("#"), F.col(group))


def estimates(rows: DataFrame, most_steps: int = MOST_STEPS) -> DataFrame:
    """Per group: mean, inverse Cholesky factor of the covariance, its determinant and the correction of distances."""
    base = rows.where(~F.col("base_failed")).select("g", "doc_id", *X)
    # n_rows is the number of all rows of a group, n of those that pass the base rules.
    sizes = rows.groupBy("g").agg(F.count("*").alias("n_rows"))
    medians = base.groupBy("g").agg(F.count("*").alias("n"), *[_median(F.col(c)).alias(f"m{i}") for i, c in enumerate(X)])
    middle = materialise(sizes.join(medians, "g"), "rules-median")
    params = materialise(_starts(base, middle), "rules-starts")
    tries = base.withColumn("g", F.explode(F.array(*[_tried("g", F.lit(k)) for k in range(STARTS)])))
    total, found = params.agg(F.sum("n_rows")).first()[0] or 0, None
    for n in range(most_steps):
        params = materialise(_concentrated(tries, params, total), f"rules-step-{n}")
        found = params if found is None else found.unionByName(params)
        fell = params.agg(F.max(F.col("was") - F.col("logdet"))).first()[0]
        if fell is None or fell <= SETTLED:
            break
    name = F.expr("substr(g, length(substring_index(g, '#', 1)) + 2)")
    chosen = F.min_by(F.struct("n_rows", *PARAMS), F.struct(F.round("logdet", 6), F.substring_index("g", "#", 1)))
    params = materialise(found.groupBy(name.alias("name")).agg(chosen.alias("p")).select(F.col("name").alias("g"), "p.*"), "rules-best")
    halves = _with_distance(base, params).groupBy("g").agg(F.percentile("step", 0.5).alias("half"))
    df = F.greatest(F.lit(1), F.col("df"))
    of = lambda values: F.get(F.array(*[F.lit(v) for v in values]), df - 1)
    # Distances of rows from an estimate out of n such rows are larger by this factor (as in Hotelling's test).
    finite = (F.col("n") * F.col("n") - 1) / (F.col("n") * F.greatest(F.lit(1), F.col("n") - df))
    scale = F.greatest(F.lit(1.0), F.expm1(F.col("half") / GRID) / of(CHI2_MEDIAN)) * F.greatest(F.lit(1.0), finite) * of(CHI2_FAR) / CUTOFF
    done = params.join(halves, "g").join(middle.select("g", "n"), "g").withColumn("scale", scale).drop("half", "n")
    return materialise(done, "rules-params")


COUNTS = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words"]


def verdicts(docs: DataFrame) -> DataFrame:
    """doc_id, row_key, the statistics, base_failed, the corrected distance and kept of every document."""
    named = docs.select("doc_id", "lang", "source", "text", F.xxhash64("doc_id", "text").alias("row_key"))
    counted = with_statistics(named).drop("text").withColumn("base_failed", base_failed())
    rows = materialise(counted.select("*", *[v.alias(c) for v, c in zip(vector(), X)]), "rules-rows")
    rows = materialise(grouped(rows), "rules-grouped")
    judged = _with_distance(rows, estimates(rows)).withColumn("distance", F.col("d2") / F.col("scale"))
    kept = ~F.col("base_failed") & (F.col("distance") <= CUTOFF)
    return judged.select("doc_id", "row_key", *COUNTS, "base_failed", "distance", F.coalesce(kept, F.lit(False)).alias("kept"))


def filtered(docs: DataFrame) -> DataFrame:
    """The rows of ``docs`` that the rules keep."""
    keep = verdicts(docs).where("kept").select(F.coalesce("doc_id", F.lit(-1)).alias("id"), F.col("row_key").alias("key")).distinct()
    held, back = aliased(docs, id=F.coalesce("doc_id", F.lit(-1)), key=F.xxhash64("doc_id", "text"))
    return held.join(keep, ["id", "key"], "left_semi").select(back)


def op9_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return verdicts(table(spark, sf_dir, "documents")).select("doc_id", *COUNTS, "base_failed", "kept")


def rules_base(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The part of ``op9_rules`` that SQL can express: the statistics and the base rules."""
    counted = with_statistics(table(spark, sf_dir, "documents").select("doc_id", "text"))
    return counted.select("doc_id", *COUNTS, base_failed().alias("base_failed"))


BASE_SQL = r"""
WITH w AS (
  SELECT doc_id, coalesce(text, '') AS text, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS ws,
         list_filter(string_split(coalesce(text, ''), chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) AS ls
  FROM documents
), t AS (
  SELECT doc_id, i, concat_ws(' ', ws[i], ws[i + 1], ws[i + 2]) AS tri FROM w, unnest(range(1, len(ws) - 1)) u(i)
), d AS (
  SELECT doc_id, i, count(*) OVER (PARTITION BY doc_id, tri) AS c FROM t
), p AS (
  SELECT doc_id, count(DISTINCT i + k) AS n_repeat_words FROM d, range(3) r(k) WHERE c > 1 GROUP BY 1
), s AS (
  SELECT doc_id, len(ws)::BIGINT AS n_words, length(regexp_replace(text, '[\x20\x09-\x0D]', '', 'g'))::BIGINT AS word_chars,
         len(regexp_extract_all(text, '[#*$%&|<>]'))::BIGINT AS n_symbols, (len(ls) - len(list_distinct(ls)))::BIGINT AS n_dup_lines,
         coalesce(n_repeat_words, 0)::BIGINT AS n_repeat_words
  FROM w LEFT JOIN p USING (doc_id)
)
SELECT *, n_words < 50 OR 100 * n_repeat_words > 50 * n_words AS base_failed FROM s
"""
