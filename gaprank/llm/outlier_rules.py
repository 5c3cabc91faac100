"""Quality rules: word statistics, two base rules, and robust multivariate outliers for each language and source.

Every step is a DataFrame operation. The statistics of a text are computed in its own row; estimates come
from sums over bins, so a hot source costs no more than one row for each task and bin. Statistics enter the
estimates as whole numbers, so their sums, and with them the verdicts, don't depend on the order of rows.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from .common import SPACE, small, stored, words

#: Fixed base rules.
MIN_WORDS = 50
MAX_REPEAT_PERCENT = 50
#: Share of a group's rows that its estimates rest on, most steps of concentration, the change of a logarithm of
#: the determinant that counts as none, and the part of a group of regular texts that may lie beyond the cutoff.
HALF, STEPS, STILL, TAIL = 0.75, 12, 1e-3, 1e-3
#: Parts of a group's rows where estimates of too many groups for a broadcast are joined by a shuffle.
SALTS = 64
#: Groups of fewer rows take the estimates of their language, and languages of fewer those of all rows.
MIN_ROWS = 50
UNIT = 1000
#: The transformed statistics, and for each a standard deviation against a zero variance. Floors so small that
#: each statistic by itself can pass the cutoff: the estimated scatter decides.
FEATURES = ("f_length", "f_symbols", "f_lines", "f_repeats")
FLOORS = (0.06, 0.1, 0.1, 0.1)


def let(value: Column, use) -> Column:
    """use(value), with value computed once for the row."""
    return F.transform(F.array(value), use)[0]


def repeated_words(w: Column, k: int = 3) -> Column:
    """Words inside k-word windows that stand twice or more in the array w (64-bit window hashes)."""
    n = F.size(w)
    windows = F.when(n < k, F.array().cast("array<struct<h:bigint,at:int>>")).otherwise(
        F.transform(F.sequence(F.lit(1), F.greatest(n - (k - 1), F.lit(1))), lambda i: F.struct(F.xxhash64(*(F.get(w, i + (j - 1)) for j in range(k))).alias("h"), i.alias("at")))
    )

    def covered(s: Column) -> Column:
        before = F.concat(F.array(F.lit(None).cast("struct<h:bigint,at:int>")), F.slice(s, 1, F.greatest(F.size(s) - 1, F.lit(0))))
        after = F.concat(F.slice(s, 2, F.greatest(F.size(s), F.lit(1))), F.array(F.lit(None).cast("struct<h:bigint,at:int>")))
        near = F.zip_with(before, after, lambda a, b: F.struct(a["h"].alias("a"), b["h"].alias("b")))
        marked = F.zip_with(s, near, lambda x, y: F.when((x["h"] == y["a"]) | (x["h"] == y["b"]), x["at"]))
        return let(F.sort_array(F.filter(marked, lambda p: p.isNotNull())), gaps)

    def gaps(p: Column) -> Column:
        following = F.concat(F.slice(p, 2, F.greatest(F.size(p), F.lit(1))), F.array(F.lit(None).cast("int")))
        steps = F.zip_with(p, following, lambda a, b: F.least(F.coalesce(b - a, F.lit(k)), F.lit(k)))
        return F.aggregate(steps, F.lit(0).cast("long"), lambda total, x: total + x)

    def count(v: Column) -> Column:
        hashes = F.transform(v, lambda x: x["h"])
        return F.when(F.size(F.array_distinct(hashes)) == F.size(v), F.lit(0).cast("long")).otherwise(let(F.sort_array(v), covered))

    return let(windows, count)


def text_statistics(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", carry: tuple[str, ...] = ("lang", "source")) -> DataFrame:
    """id, carried columns, and n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed."""
    text = F.coalesce(F.col(text_col), F.lit(""))
    with_words = df.select(F.col(id_col), *(F.col(c) for c in carry), text.alias("text")).withColumn("words", words(F.col("text")))
    lines = F.filter(F.split("text", "\n"), lambda x: F.btrim(x, F.lit(" \t\n\x0b\x0c\r")) != "")
    out = with_words.select(
        id_col,
        *carry,
        F.size("words").cast("long").alias("n_words"),
        F.length(F.regexp_replace("text", SPACE, "")).cast("long").alias("word_chars"),
        (F.length("text") - F.length(F.translate("text", "#*$%&|<>", ""))).cast("long").alias("n_symbols"),
        let(lines, lambda x: F.size(x) - F.size(F.array_distinct(x))).cast("long").alias("n_dup_lines"),
        let(lines, lambda x: F.size(x)).cast("long").alias("n_lines"),
        let(F.col("words"), lambda w: repeated_words(w)).cast("long").alias("n_repeat_words"),
    )
    return out.withColumn("base_failed", (F.col("n_words") < MIN_WORDS) | (100 * F.col("n_repeat_words") > MAX_REPEAT_PERCENT * F.col("n_words")))


def features() -> list[Column]:
    """The statistics on scales where regular texts scatter evenly, as whole thousandths."""
    n, chars = F.greatest("n_words", F.lit(1)), F.greatest("word_chars", F.lit(1))
    exact = (
        F.log(F.greatest("word_chars", F.lit(1)) / n),
        F.log1p(200 * F.col("n_symbols") / chars),
        F.log1p(20 * F.col("n_dup_lines") / F.greatest("n_lines", F.lit(1))),
        F.log1p(20 * F.col("n_repeat_words") / n),
    )
    return [F.round(UNIT * x).cast("long").alias(f) for f, x in zip(FEATURES, exact)]


def chi_square(x: float, df: int) -> float:
    """Distribution function by the series of the incomplete gamma function."""
    a, y = df / 2, x / 2
    if y <= 0:
        return 0.0
    term = total = 1 / a
    k = a
    while term > total * 1e-16:
        k += 1
        term *= y / k
        total += term
    return min(1.0, total * math.exp(-y + a * math.log(y) - math.lgamma(a)))


def chi_square_quantile(p: float, df: int) -> float:
    lo, hi = 0.0, 400.0
    for _ in range(200):
        mid = (lo + hi) / 2
        lo, hi = (mid, hi) if chi_square(mid, df) < p else (lo, mid)
    return hi


def _distance(p: int) -> Column:
    """Squared Mahalanobis distance by forward substitution through the factor columns l_ij and means m_i."""
    z: list[Column] = []
    for i in range(p):
        rest = F.col(FEATURES[i]) / F.lit(float(UNIT)) - F.col(f"m_{i}")
        for j in range(i):
            rest = rest - F.col(f"l_{i}_{j}") * z[j]
        z.append(rest / F.col(f"l_{i}_{i}"))
    return sum((x * x for x in z[1:]), z[0] * z[0])


def _sums(p: int) -> list[Column]:
    """Count, sums and sums of products; decimals can't overflow and don't depend on the order of rows."""
    q = [F.col(f) for f in FEATURES[:p]]
    total = lambda x: F.sum(x.cast("decimal(20,0)"))
    return [F.count("*").alias("n"), *(total(q[i]).alias(f"s_{i}") for i in range(p)), *(total(q[i] * q[j]).alias(f"s_{i}_{j}") for i in range(p) for j in range(i + 1))]


def _moments(sums: DataFrame, group: list[str], p: int, scale: float) -> DataFrame:
    """Means and the Cholesky factor of the scaled, floored covariance, from summed columns."""
    n = F.col("n").cast("double")
    mean = [F.col(f"s_{i}").cast("double") / n / UNIT for i in range(p)]
    cov = {}
    for i in range(p):
        for j in range(i + 1):
            c = (F.col(f"s_{i}_{j}").cast("double") / n / (UNIT * UNIT) - mean[i] * mean[j]) * scale
            cov[i, j] = c + FLOORS[i] ** 2 if i == j else c
    df = sums.select(*group, "n", *(m.alias(f"m_{i}") for i, m in enumerate(mean)), *(c.alias(f"c_{i}_{j}") for (i, j), c in cov.items()))
    for i in range(p):  # row by row of the factor; the floor on the diagonal keeps it positive
        for j in range(i + 1):
            rest = F.col(f"c_{i}_{j}")
            for k in range(j):
                rest = rest - F.col(f"l_{i}_{k}") * F.col(f"l_{j}_{k}")
            df = df.withColumn(f"l_{i}_{j}", F.sqrt(F.greatest(rest, F.lit(FLOORS[i] ** 2 / 4))) if i == j else rest / F.col(f"l_{j}_{j}"))
    return df.select(*group, "n", *(f"m_{i}" for i in range(p)), *(f"l_{i}_{j}" for i in range(p) for j in range(i + 1)))


def _medians(rows: DataFrame, group: list[str], p: int) -> DataFrame:
    """A start that outliers can't move: coordinate medians and scaled median deviations, read off histograms."""
    long = rows.select(*group, F.explode(F.array(*(F.struct(F.lit(i).alias("i"), F.col(FEATURES[i]).alias("q")) for i in range(p)))).alias("x")).select(*group, "x.i", "x.q")

    def middle(df: DataFrame, name: str) -> DataFrame:
        hist = df.groupBy(*group, "i", "q").count()
        w = W.partitionBy(*group, "i")
        run = hist.withColumn("below", F.sum("count").over(w.orderBy("q"))).withColumn("all", F.sum("count").over(w))
        return run.filter(2 * F.col("below") >= F.col("all")).groupBy(*group, "i").agg(F.min("q").alias(name))

    med = stored(middle(long, "med"), "medians")
    dev = middle(attached(long, med, [*group, "i"]).withColumn("q", F.abs(F.col("q") - F.col("med"))), "dev")
    both = med.join(dev, [*group, "i"]).groupBy(*group).agg(
        *(F.max(F.when(F.col("i") == i, F.col("med"))).alias(f"md_{i}") for i in range(p)), *(F.max(F.when(F.col("i") == i, F.col("dev"))).alias(f"dv_{i}") for i in range(p))
    )
    floor = lambda i: F.sqrt(F.pow(1.4826 * F.col(f"dv_{i}") / UNIT, 2) + FLOORS[i] ** 2)
    return both.select(*group, *((F.col(f"md_{i}") / F.lit(float(UNIT))).alias(f"m_{i}") for i in range(p)), *((floor(i) if i == j else F.lit(0.0)).alias(f"l_{i}_{j}") for i in range(p) for j in range(i + 1)))


def attached(rows: DataFrame, fit: DataFrame, group: list[str], how: str = "inner") -> DataFrame:
    """rows with the estimates of their group: broadcast where the (stored) estimates are small, else by a shuffle in which a
    group's rows are dealt to SALTS parts."""
    if small(fit):
        return rows.join(F.broadcast(fit), group, how)
    salted = fit.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
    salt = F.pmod(F.xxhash64(*rows.columns), F.lit(SALTS)).cast("int")
    return rows.withColumn("salt", salt).join(salted, [*group, "salt"], how).drop("salt")


def concentrate(rows: DataFrame, group: list[str], half: float = HALF, steps: int = STEPS) -> DataFrame:
    """Minimum-covariance-determinant estimates of each group: n, means m_i and Cholesky factors l_ij.

    From one robust start, each step keeps the share `half` of a group with the smallest distances and takes their moments,
    until no group's determinant changes, or for `steps` steps. Distances are ranked in bins of 1/64 of a power of two, and a
    bin is kept whole: its sums are all that leaves a task. But for the width of the last bin and the floors, no step raises
    the determinant.
    """
    p = len(FEATURES)
    scale = half / chi_square(chi_square_quantile(half, p), p + 2)
    fit = stored(_medians(rows, group, p), "start")
    size = lambda df, name: df.select(*group, sum((F.log(f"l_{i}_{i}") for i in range(1, p)), F.log("l_0_0")).alias(name))
    for _ in range(steps):
        binned = attached(rows, fit, group).withColumn("bin", F.floor(64 * F.log2(F.greatest(_distance(p), F.lit(1e-6)))))
        sums = binned.groupBy(*group, "bin").agg(*_sums(p))
        w = W.partitionBy(*group)
        sums = sums.withColumn("upto", F.sum("n").over(w.orderBy("bin"))).withColumn("all", F.sum("n").over(w))
        inner = sums.filter((F.col("upto") - F.col("n")) < half * F.col("all")).drop("bin", "upto", "all")
        names = [c for c in inner.columns if c not in group]
        new = stored(_moments(inner.groupBy(*group).agg(*(F.sum(c).alias(c) for c in names)), group, p, scale), "mcd")
        moved = size(new, "now").join(size(fit, "before"), group).filter(F.abs(F.col("now") - F.col("before")) > STILL)
        fit = new
        if moved.isEmpty():
            break
    return fit


def judge(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", source_col: str = "source", tail: float = TAIL) -> DataFrame:
    """One row per row of df: id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed,
    distance (squared, null where the base rules failed) and kept.

    Null, empty and blank texts have no words and fail the base rules; null languages and sources form groups of
    their own; groups too small for estimates take their language's, then those of all rows; equal rows get
    equal verdicts; an empty table gives an empty result; other columns are not read.
    """
    named = df.select(F.col(id_col).alias("id"), F.coalesce(F.col(lang_col).cast("string"), F.lit("\x00")).alias("g_lang"), F.coalesce(F.col(source_col).cast("string"), F.lit("\x00")).alias("g_source"), F.col(text_col).alias("text"))
    stats = text_statistics(named, "id", "text", ("g_lang", "g_source"))
    rows = stored(stats.select("*", *features()), "statistics")
    sound = rows.filter("NOT base_failed").select(F.lit(0).alias("g_all"), "g_lang", "g_source", *FEATURES)
    p = len(FEATURES)
    cutoff = chi_square_quantile(1 - tail, p)
    judged = rows.withColumn("g_all", F.lit(0))
    for name, group in (("own", ["g_lang", "g_source"]), ("of_lang", ["g_lang"]), ("of_all", ["g_all"])):
        fit = concentrate(sound, group).withColumnRenamed("n", "n_fit")
        judged = attached(judged, fit, group, "left").withColumn(name, F.when(F.col("n_fit") >= HALF * MIN_ROWS if name != "of_all" else F.lit(True), _distance(p)))
        judged = judged.drop("n_fit", *(f"m_{i}" for i in range(p)), *(f"l_{i}_{j}" for i in range(p) for j in range(i + 1)))
    distance = F.when(~F.col("base_failed"), F.coalesce("own", "of_lang", "of_all"))
    return judged.select(
        F.col("id").alias(id_col), "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", distance.alias("distance"), F.coalesce(distance <= cutoff, F.lit(False)).alias("kept")
    )
