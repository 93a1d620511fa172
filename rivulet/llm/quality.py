"""Quality rules with robust multivariate outliers, in DataFrame functions only.

Counts come from each whole text in one pass without rows per word. Four transformed statistics form a vector: log of the mean word
length, root of the symbol share, shares of repeated lines and of words in repeated three-word windows (both
damped in short texts). Per language and source, a minimum-covariance-determinant estimate of the vectors that pass the base
rules gives centre and scatter: from two deterministic starts (medians with quartile ranges; the same with the covariance of tanh-wrapped
scores), each step keeps the half of the rows with the smallest distances and takes their mean and covariance anew; the
start with the smaller determinant wins. A vector is rejected if its squared Mahalanobis distance exceeds CUTOFF, with FLOORS added to
the scatter, so that a group whose rows are all alike doesn't reject the slightest change.

A step is one aggregation by group and logarithmic distance bin of counts and moments, which combine before the shuffle;
the half is the bins up to the one where it is reached. So nothing is sorted or collected, whatever a group's size. Groups
of fewer than LEAST_ROWS rows use the estimate of their language, and languages with fewer that of all rows; where that is too small
too, only the base rules hold.

Defined cases: null, empty or blank text has no words and fails the base rules; null language or source is a
value of its own; ties share a bin and are kept or left together; repeated rows count as rows; an empty table gives no rows; other columns
are ignored. Windows are compared by 64-bit hashes of their words.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import drop_staged, staged

#: Fixed values of the base rules.
LEAST_WORDS, MOST_REPEATED_PERCENT = 50, 50
#: Squared distance beyond which a vector is rejected (chi-square with 4 degrees, 0.99998), the median of that
#: distribution's factor for the covariance of half the rows, and standard deviations that always count as usual.
CUTOFF, HALF_FACTOR, FLOORS = 27.0, 2.11, (0.08, 0.06, 0.04, 0.04)
STEPS, LEAST_ROWS, BINS_PER_E = 6, 50, 32
#: Groups up to which estimates are broadcast; parts of a group beyond that.
FEW_GROUPS, SALTS = 20_000, 32
_WHITE, _P = " \t\n\x0b\x0c\r", 4


def _let(value: Column, body: Callable[[Column], Column]) -> Column:
    """body of a value that is computed once."""
    return F.get(F.transform(F.array(value), body), F.lit(0))


def _repeated(hashes: Column) -> Column:
    """Words covered by the windows whose hash occurs twice or more; hashes: of the windows in order."""

    def covered(places: Column) -> Column:
        own = F.transform(places, lambda p, k: F.least(F.lit(3), F.coalesce(F.get(places, k + 1) - p, F.lit(3))))
        return F.aggregate(own, F.lit(0), lambda x, y: x + y)

    def places(s: Column) -> Column:
        same = lambda e, k: e["h"] == F.get(s, k)["h"]
        return F.sort_array(F.array_compact(F.transform(s, lambda e, k: F.when(same(e, k - 1) | same(e, k + 1), e["i"]))))

    ordered = F.sort_array(F.transform(hashes, lambda h, i: F.struct(h.alias("h"), i.alias("i"))))
    return F.when(F.size(F.array_distinct(hashes)) == F.size(hashes), 0).otherwise(_let(_let(ordered, places), covered))


def _word_counts(text: Column) -> Column:
    def counts(words: Column) -> Column:
        hashes = F.transform(F.slice(words, 3, F.greatest(F.size(words) - 2, F.lit(0))), lambda w, i: F.xxhash64(F.get(words, i), F.get(words, i + 1), w))
        return F.struct(F.size(words).cast("long").alias("n_words"), F.length(F.array_join(words, "")).cast("long").alias("word_chars"), _let(hashes, _repeated).cast("long").alias("n_repeat_words"))

    bare = F.btrim(text, F.lit(_WHITE))
    return _let(F.when(bare == "", F.array().cast("array<string>")).otherwise(F.split(bare, r"[ \t-\r]+")), counts)


def _line_counts(text: Column) -> Column:
    lines = F.filter(F.split(text, "\n"), lambda x: F.btrim(x, F.lit(_WHITE)) != "")
    return _let(lines, lambda x: F.struct(F.size(x).cast("long").alias("n_lines"), (F.size(x) - F.size(F.array_distinct(x))).cast("long").alias("n_dup_lines")))


def counted(docs: DataFrame, carry: list[str], text: str = "text") -> DataFrame:
    """The columns `carry`, `__base` with the counts and base_failed, and `__x` with the transformed vector of every row."""
    whole = F.coalesce(F.col(text), F.lit(""))
    df = docs.select(*carry, _word_counts(whole).alias("__w"), _line_counts(whole).alias("__l"), F.regexp_count(whole, F.lit(r"[#*$%&|<>]")).cast("long").alias("__s"))
    w, l = F.col("__w"), F.col("__l")
    failed = (w["n_words"] < LEAST_WORDS) | (100 * w["n_repeat_words"] > MOST_REPEATED_PERCENT * w["n_words"])
    vector = [F.log(F.greatest(w["word_chars"], F.lit(1)) / F.greatest(w["n_words"], F.lit(1))), F.sqrt(F.col("__s") / F.greatest(w["word_chars"], F.lit(1))), l["n_dup_lines"] / (l["n_lines"] + 8), w["n_repeat_words"] / (w["n_words"] + 50)]
    base = F.struct(w["n_words"].alias("n_words"), w["word_chars"].alias("word_chars"), F.col("__s").alias("n_symbols"), l["n_dup_lines"].alias("n_dup_lines"), w["n_repeat_words"].alias("n_repeat_words"), failed.alias("base_failed"))
    return df.select(*carry, base.alias("__base"), F.array(*vector).alias("__x"))


def _key(*parts: Column) -> Column:
    """One string per group and number of parts; null parts differ from all values."""
    return F.to_json(F.struct(F.lit(len(parts)).alias("parts"), *(p.alias(f"k{i}") for i, p in enumerate(parts))), {"ignoreNullFields": "false"})


def levels(lang: Column, source: Column) -> list[Column]:
    """Keys of a row's groups, from the narrowest."""
    return [_key(lang, source), _key(lang), F.lit("{}all")]


def _scatter_columns(mean: list[Column], cov: dict, ridge: list[float]) -> dict[str, Column]:
    return {f"m{i}": mean[i] for i in range(_P)} | {f"v{i}{j}": cov[i, j] + (ridge[i] if i == j else 0.0) for i in range(_P) for j in range(i + 1)}


def _cholesky(params: DataFrame) -> DataFrame:
    """params (m*, v*: mean and covariance) with l*, the lower factor of the covariance, and det."""
    for i in range(_P):
        for j in range(i + 1):
            rest = F.col(f"v{i}{j}")
            for k in range(j):
                rest = rest - F.col(f"l{i}{k}") * F.col(f"l{j}{k}")
            params = params.withColumn(f"l{i}{j}", F.sqrt(F.greatest(rest, F.lit(1e-12))) if i == j else rest / F.col(f"l{j}{j}"))
    det = F.lit(1.0)
    for i in range(_P):
        det = det * F.col(f"l{i}{i}") * F.col(f"l{i}{i}")
    return params.withColumn("det", det)


def squared_distance(x: Column) -> Column:
    """Squared Mahalanobis distance of x with the columns m*, l*."""
    parts: list[Column] = []
    for i in range(_P):
        rest = F.get(x, F.lit(i)) - F.col(f"m{i}")
        for k in range(i):
            rest = rest - F.col(f"l{i}{k}") * parts[k]
        parts.append(rest / F.col(f"l{i}{i}"))
    total = parts[0] * parts[0]
    for y in parts[1:]:
        total = total + y * y
    return total


#: A small ridge while the determinant is minimised.
_RIDGE = [(f / 8) ** 2 for f in FLOORS]
_PAIRS = [(i, j) for i in range(_P) for j in range(i + 1)]


def _moments(x: list[Column]) -> list[Column]:
    return [F.count("*").alias("n"), *(F.sum(x[i]).alias(f"s{i}") for i in range(_P)), *(F.sum(x[i] * x[j]).alias(f"q{i}{j}") for i, j in _PAIRS)]


def _from_moments(ridge: list[float]) -> dict[str, Column]:
    mean = [F.col(f"s{i}") / F.col("n") for i in range(_P)]
    return _scatter_columns(mean, {(i, j): F.col(f"q{i}{j}") / F.col("n") - mean[i] * mean[j] for i, j in _PAIRS}, ridge)


def _beside(rows: DataFrame, small: DataFrame, groups: int, key: Column, how: str = "inner") -> DataFrame:
    """rows joined with small (column key, once per group; at most `groups` rows) where key says so, without small's key.

    Up to FEW_GROUPS rows, some 200 bytes each, small is broadcast. Beyond that both sides are dealt by key and one of SALTS numbers, so that a
    group with a large share of the rows doesn't lie in one task.
    """
    if groups <= FEW_GROUPS:
        return rows.join(F.broadcast(small.withColumnRenamed("key", "__own")), key == F.col("__own"), how).drop("__own")
    dealt = small.withColumnRenamed("key", "__own").withColumn("__salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
    salted = rows.withColumn("__row", F.pmod(F.xxhash64("__x"), F.lit(SALTS)).cast("int"))
    return salted.join(dealt, (key == F.col("__own")) & (F.col("__row") == F.col("__salt")), how).drop("__own", "__row", "__salt")


def estimates(rows: DataFrame) -> DataFrame:
    """key with m*, l* (centre, and factor of the scatter that squared_distance takes) of every group; rows: key, __x; best staged."""
    x = [F.get("__x", F.lit(i)) for i in range(_P)]
    marks = rows.groupBy("key").agg(F.count("*").alias("rows"), *(F.percentile_approx(x[i], F.array(F.lit(0.25), F.lit(0.5), F.lit(0.75)), 1000).alias(f"t{i}") for i in range(_P))).filter(F.col("rows") >= LEAST_ROWS)
    scale = [F.greatest((F.get(f"t{i}", F.lit(2)) - F.get(f"t{i}", F.lit(0))) * 0.7413, F.lit(FLOORS[i] / 8)) for i in range(_P)]
    marks = staged(marks.select("key", "rows", *(F.get(f"t{i}", F.lit(1)).alias(f"c{i}") for i in range(_P)), *(s.alias(f"d{i}") for i, s in enumerate(scale))))
    groups = marks.count()
    plain = marks.select("key", "rows", F.lit(0).alias("start"), *(c.alias(k) for k, c in _scatter_columns([F.col(f"c{i}") for i in range(_P)], {(i, j): F.col(f"d{i}") * F.col(f"d{i}") if i == j else F.lit(0.0) for i, j in _PAIRS}, _RIDGE).items()))
    z = [F.tanh((x[i] - F.col(f"c{i}")) / F.col(f"d{i}")) for i in range(_P)]
    wrapped = _beside(rows, marks, groups, F.col("key")).groupBy("key").agg(*_moments(z)).join(marks, "key")
    wrapped = wrapped.select("key", "rows", F.lit(1).alias("start"), *(c.alias(k) for k, c in _scatter_columns([F.col(f"c{i}") for i in range(_P)], {(i, j): F.col(f"q{i}{j}") / F.col("n") * F.col(f"d{i}") * F.col(f"d{j}") for i, j in _PAIRS}, _RIDGE).items()))
    params = staged(_cholesky(plain.unionByName(wrapped)))
    upto = Window.partitionBy("key", "start").orderBy("bin").rowsBetween(Window.unboundedPreceding, 0)
    for _ in range(STEPS):
        bins = _beside(rows, params, 2 * groups, F.col("key")).select("key", "rows", "start", F.floor(F.log(squared_distance(F.col("__x")) + 1e-6) * BINS_PER_E).cast("int").alias("bin"), "__x")
        summed = bins.groupBy("key", "rows", "start", "bin").agg(*_moments(x))
        names = ["n", *(f"s{i}" for i in range(_P)), *(f"q{i}{j}" for i, j in _PAIRS)]
        run = summed.select("key", "rows", "start", "bin", *(F.sum(c).over(upto).alias(c) for c in names)).filter(2 * F.col("n") >= F.col("rows") + _P + 1)
        half = run.groupBy("key", "rows", "start").agg(F.min_by(F.struct(*names), "bin").alias("h")).select("key", "rows", "start", "h.*")
        new = staged(_cholesky(half.select("key", "rows", "start", *(c.alias(k) for k, c in _from_moments(_RIDGE).items()))))
        drop_staged(params)
        params = new
    kept = [*(f"m{i}" for i in range(_P)), *(f"v{i}{j}" for i, j in _PAIRS)]
    best = params.groupBy("key").agg(F.min_by(F.struct(*kept), F.struct("det", "start")).alias("h")).select("key", "h.*")
    final = best.select("key", *(f"m{i}" for i in range(_P)), *(((F.col(f"v{i}{j}") - (_RIDGE[i] if i == j else 0.0)) * HALF_FACTOR + (FLOORS[i] ** 2 if i == j else 0.0)).alias(f"v{i}{j}") for i, j in _PAIRS))
    return staged(_cholesky(final).drop(*(f"v{i}{j}" for i, j in _PAIRS), "det"))


def fit(stats: DataFrame) -> DataFrame:
    """Estimates of all groups, languages and the whole; stats: __lang, __source, __base, __x."""
    sound = stats.filter(~F.col("__base.base_failed")).select(F.explode(F.array(*levels(F.col("__lang"), F.col("__source")))).alias("key"), "__x")
    return estimates(sound)


def judged(stats: DataFrame, params: DataFrame) -> DataFrame:
    """stats with __kept; the narrowest estimate there is counts."""
    found, groups = stats, params.count()
    for i, key in enumerate(levels(F.col("__lang"), F.col("__source"))):
        own = params.select("key", F.struct(*(c for c in params.columns if c != "key")).alias(f"__e{i}"))
        found = _beside(found, own, groups, key, "left")
    found = found.withColumn("__e", F.coalesce("__e0", "__e1", "__e2"))
    flat = found.select(*stats.columns, *(F.col(f"__e.{c}").alias(c) for c in params.columns if c != "key"))
    inlier = F.coalesce(squared_distance(F.col("__x")) <= CUTOFF, F.lit(True))
    return flat.select(*stats.columns, (~F.col("__base.base_failed") & inlier).alias("__kept"))


def quality(docs: DataFrame) -> DataFrame:
    """doc_id, the counts, base_failed and kept of every row of docs (doc_id, text, lang, source)."""
    renamed = docs.select(F.col("doc_id").alias("__id"), F.col("lang").alias("__lang"), F.col("source").alias("__source"), "text")
    stats = staged(counted(renamed, ["__id", "__lang", "__source"]))
    found = judged(stats, fit(stats))
    return found.select(F.col("__id").alias("doc_id"), "__base.*", F.col("__kept").alias("kept"))


def keep(docs: DataFrame) -> DataFrame:
    """The rows of docs that quality() keeps, all columns. The counts are taken once to fit and once to filter, so that no text is shuffled or stored."""
    tagged = docs.select(*docs.columns, F.col("lang").alias("__lang"), F.col("source").alias("__source"))
    params = fit(staged(counted(tagged.select("__lang", "__source", "text"), ["__lang", "__source"])))
    return judged(counted(tagged, [*docs.columns, "__lang", "__source"]), params).filter("__kept").select(*docs.columns)
