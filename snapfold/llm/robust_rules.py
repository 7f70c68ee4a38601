"""Quality rules: plain base rules and robust multivariate outliers, with DataFrame functions only.

Every text gives a vector of transformed statistics. For each (lang, source) a minimum-covariance-determinant estimate is made by concentration
steps: start from medians and median deviations, and from plain means and covariances, then again and again take the `share` of documents with the least Mahalanobis distances and
compute mean and covariance from these. All groups take each step together: one grouped aggregation of sums a step, so a hot group is
combined before it is shuffled. Steps end when no determinant changes; of a group's starts the one of least determinant counts. A document goes if its squared distance, scaled for consistency, is beyond the chi-square limit.

Groups of fewer than `least_rows` documents (or without spread) use the estimate of all documents. A null text has no words. Null lang or source is a group of its own.
Documents that the base rules reject take no part in the estimates. An empty table gives no rows.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import WORD, join_by_key, materialize

STATS = ("log_words", "word_chars", "symbols", "dup_lines", "repeats")


@dataclass(frozen=True)
class RobustSettings:
    share: float = 0.75
    #: The most steps, and the change of a log determinant that counts as none.
    steps: int = 20
    settled: float = 0.01
    least_rows: int = 60
    #: Chi-square quantile for five statistics (0.999) and the consistency factor of a 75 % subset (chi-square 0.75 quantile of 5 and 7 degrees).
    limit: float = 20.515
    consistency: float = 1.62
    #: Least standard deviation of each statistic: below it a statistic counts as constant in a group.
    floor: tuple[float, ...] = (0.05, 0.05, 0.01, 0.02, 0.03)


def word_list(text: Column) -> Column:
    return F.regexp_extract_all(text, F.lit(f"({WORD})"), F.lit(1))


def statistics(docs: DataFrame, width: int = 5) -> DataFrame:
    """doc_id, lang, source and the base counts of every text."""
    text = F.coalesce(F.col("text"), F.lit(""))
    one = docs.select("doc_id", "lang", "source", text.alias("_t"))
    two = one.withColumn("_w", word_list(F.col("_t")))
    lines = F.filter(F.split("_t", "\n", -1), lambda x: x.rlike(WORD))
    three = two.select(
        "doc_id", "lang", "source", F.size("_w").cast("long").alias("n_words"),
        F.length(F.regexp_replace("_t", r"[\x20\x09-\x0D]", "")).cast("long").alias("word_chars"),
        (F.length("_t") - F.length(F.translate("_t", "#*$%&|<>", ""))).cast("long").alias("n_symbols"),
        lines.alias("_l"), F.transform("_w", lambda w: F.xxhash64(w)).alias("_h"),
    )
    grams = F.when(F.col("n_words") >= width, F.transform(F.sequence(F.lit(1), (F.col("n_words") - (width - 1)).cast("int")), lambda i: F.xxhash64(*[F.element_at("_h", i + k) for k in range(width)])))
    four = three.withColumn("n_dup_lines", (F.size("_l") - F.size(F.array_distinct("_l"))).cast("long")).withColumn("_g", grams).drop("_l", "_h")
    # places of windows that occur again: sort (window, place), keep those with an equal neighbour, sort by place
    placed = F.sort_array(F.transform("_g", lambda g, i: F.struct(g.alias("g"), i.alias("i"))))
    again = four.withColumn("_s", F.when(F.size(F.array_distinct("_g")) < F.size("_g"), placed)).drop("_g")
    last = F.size("_s")
    hit = F.filter(F.transform("_s", lambda x, k: F.when(
        ((k > 0) & (F.get("_s", k - 1)["g"] == x["g"])) | ((k < last - 1) & (F.get("_s", k + 1)["g"] == x["g"])), x["i"])), lambda i: i.isNotNull())
    five = again.withColumn("_p", F.sort_array(hit)).drop("_s")
    covered = F.aggregate(F.transform("_p", lambda i, k: F.least(F.lit(width), F.coalesce(F.get("_p", k + 1) - i, F.lit(width)))), F.lit(0).cast("long"), lambda a, x: a + x)
    return five.select("doc_id", "lang", "source", "n_words", "word_chars", "n_symbols", "n_dup_lines", F.coalesce(covered, F.lit(0)).cast("long").alias("n_repeat_words"))


def base_failed() -> Column:
    return (F.col("n_words") < 10) | (F.col("n_repeat_words") * 100 > F.col("n_words") * 20)


def transformed() -> list[Column]:
    words = F.greatest(F.col("n_words"), F.lit(1)).cast("double")
    chars = F.greatest(F.col("word_chars"), F.lit(1)).cast("double")
    return [
        F.log10(words), F.col("word_chars") / words, F.sqrt(F.col("n_symbols") / chars), F.log1p(F.col("n_dup_lines").cast("double")) / F.log1p(words), F.sqrt(F.col("n_repeat_words") / words),
    ]


D = len(STATS)
PAIRS = [(i, j) for i in range(D) for j in range(i + 1)]


def _moments(rows: DataFrame, keys: list[str], floor: tuple[float, ...]) -> DataFrame:
    """n, means m0.. and covariances c00.. of rows by key; a floor keeps statistics without spread from ruling."""
    sums = [F.count("*").cast("double").alias("n")] + [F.avg(f"x{i}").alias(f"m{i}") for i in range(D)] + [(F.covar_pop(f"x{i}", f"x{j}") if i != j else F.greatest(F.var_pop(f"x{i}"), F.lit(floor[i] ** 2))).alias(f"c{i}{j}") for i, j in PAIRS]
    return rows.groupBy(*keys).agg(*sums) if keys else rows.agg(*sums)


def _factor() -> list[tuple[str, Column]]:
    """Columns of the Cholesky factor of the covariances, each from those before it."""
    steps: list[tuple[str, Column]] = []
    for j in range(D):
        below = reduce(lambda a, b: a + b, [F.col(f"l{j}{k}") * F.col(f"l{j}{k}") for k in range(j)], F.lit(0.0))
        steps.append((f"l{j}{j}", F.sqrt(F.greatest(F.col(f"c{j}{j}") - below, F.lit(1e-9)))))
        for i in range(j + 1, D):
            dot = reduce(lambda a, b: a + b, [F.col(f"l{i}{k}") * F.col(f"l{j}{k}") for k in range(j)], F.lit(0.0))
            steps.append((f"l{i}{j}", (F.col(f"c{i}{j}") - dot) / F.col(f"l{j}{j}")))
    return steps


def _with_factor(moments: DataFrame) -> DataFrame:
    for name, column in _factor():
        moments = moments.withColumn(name, column)
    return moments.drop(*[f"c{i}{j}" for i, j in PAIRS])


def _squared(rows: DataFrame, out: str) -> DataFrame:
    """rows with the columns m*, l*: adds the squared Mahalanobis distance of x."""
    for i in range(D):
        dot = reduce(lambda a, b: a + b, [F.col(f"l{i}{k}") * F.col(f"_y{k}") for k in range(i)], F.lit(0.0))
        rows = rows.withColumn(f"_y{i}", (F.col(f"x{i}") - F.col(f"m{i}") - dot) / F.col(f"l{i}{i}"))
    total = reduce(lambda a, b: a + b, [F.col(f"_y{i}") * F.col(f"_y{i}") for i in range(D)])
    return rows.withColumn(out, total).drop(*[f"_y{i}" for i in range(D)])


def mcd_verdicts(rows: DataFrame, settings: RobustSettings = RobustSettings()) -> DataFrame:
    """rows (g, sound, x0.. , any others) with distance2; rows that aren't sound take no part in the estimates but get a distance.

    The table of estimates has one row a group; rows meet it without being dealt by group.
    """
    s = settings
    sound = rows.filter("sound")
    every = [F.lit("*").alias("g"), *[f"x{i}" for i in range(D)]]
    both = sound.select("g", *[f"x{i}" for i in range(D)]).union(sound.select(*every))  # '*': all documents
    sizes = materialize(both.groupBy("g").agg(F.count("*").alias("_n"), *[F.percentile_approx(f"x{i}", F.lit(0.5), F.lit(2000)).alias(f"m{i}") for i in range(D)]), "sizes")
    n = sizes.count()
    centred = join_by_key(both, sizes, ["g"], n)
    spread = centred.groupBy("g").agg(*[F.first(f"m{i}").alias(f"m{i}") for i in range(D)], *[F.percentile_approx(F.abs(F.col(f"x{i}") - F.col(f"m{i}")), F.lit(0.5), F.lit(2000)).alias(f"_d{i}") for i in range(D)])
    estimate = spread.select("g", *[f"m{i}" for i in range(D)], *[(F.greatest(F.col(f"_d{i}") * 1.4826, F.lit(s.floor[i])) if i == j else F.lit(0.0)).alias(f"l{i}{j}") for i, j in PAIRS])
    plain = _with_factor(_moments(both, ["g"], s.floor)).drop("n")
    estimate = materialize(estimate.withColumn("start", F.lit(0)).unionByName(plain.withColumn("start", F.lit(1))), "estimate")
    volume = reduce(lambda x, y: x + y, [2 * F.log(F.col(f"l{i}{i}")) for i in range(D)])
    for _ in range(s.steps):
        measured = _squared(join_by_key(both, estimate, ["g"], 2 * n), "d2").select("g", "start", "d2", *[f"x{i}" for i in range(D)])
        cut = materialize(measured.groupBy("g", "start").agg(F.percentile_approx("d2", F.lit(s.share), F.lit(2000)).alias("_cut")), "cut")
        inner = join_by_key(measured, cut, ["g", "start"], 2 * n).filter("d2 <= _cut")
        later = materialize(_with_factor(_moments(inner, ["g", "start"], s.floor)).drop("n"), "estimate")
        change = later.select("g", "start", volume.alias("_v")).join(estimate.select("g", "start", volume.alias("_w")), ["g", "start"]).agg(F.max(F.abs(F.col("_v") - F.col("_w")))).first()[0]
        estimate = later
        if (change or 0.0) <= s.settled:
            break
    fields = [c for c in estimate.columns if c not in ("g", "start")]
    estimate = materialize(estimate.groupBy("g").agg(F.min(F.struct(volume.alias("_v"), "start", *fields)).alias("_e")).select("g", *[F.col(f"_e.{c}").alias(c) for c in fields]), "estimate")
    if not n:  # no sound row: nothing to estimate from
        return rows.withColumn("distance2", F.lit(None).cast("double"))
    # every group with the estimate that its documents are judged by; groups without a sound row are judged by all documents
    groups = materialize(rows.select("g").distinct().join(sizes.select("g", "_n"), "g", "left").withColumn("_by", F.when(F.coalesce("_n", F.lit(0)) >= s.least_rows, F.col("g")).otherwise(F.lit("*"))).drop("_n"), "groups")
    by_group = groups.join(estimate.withColumnRenamed("g", "_by"), "_by")
    return _squared(join_by_key(rows, by_group, ["g"], groups.count()), "d2").withColumn("distance2", F.col("d2") / F.lit(s.consistency)).drop("_by", "d2", *[f"m{i}" for i in range(D)], *[f"l{i}{j}" for i, j in PAIRS])


def judge(docs: DataFrame, settings: RobustSettings = RobustSettings()) -> DataFrame:
    """doc_id, the base counts, base_failed, distance2, kept."""
    counted = materialize(statistics(docs), "statistics")
    group = F.concat_ws("\x1f", F.lit("g"), F.coalesce("lang", F.lit("\x00")), F.coalesce("source", F.lit("\x00")))
    vectors = counted.withColumn("base_failed", base_failed()).select("*", group.alias("g"), (~F.col("base_failed")).alias("sound"), *[x.alias(f"x{i}") for i, x in enumerate(transformed())])
    done = mcd_verdicts(vectors, settings)
    kept = ~F.col("base_failed") & (F.coalesce("distance2", F.lit(0.0)) <= settings.limit)
    return done.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", kept.alias("kept"), F.round("distance2", 4).alias("distance2"))
