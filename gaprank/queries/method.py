"""Queries of the method: sequences, counts, features, gold grades, ranker, cut tree, segmentations, baselines."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import baselines, features, gold, lexicon, metrics, ranker, segment, stats, text, tree
from ..plans import rowlocal, workloads
from ..plans.workloads import FIXED, shared
from ..sources.tables import table
from . import base, query
from .base import with_

STOP = ["a", "e"]


def joined(df: DataFrame) -> DataFrame:
    return df.select("sent_id", F.array_join("segments", "/").alias("segments"))


@query("clauses", with_(base.CLAUSES, "SELECT sent_id, clause, lang FROM clause"))
def clauses(spark: SparkSession, sf_dir: str) -> DataFrame:
    return shared(spark, sf_dir).clauses.select("sent_id", "clause", "lang")


@query("sentences", with_(base.CLAUSES, "SELECT sent_id, replace(clause, ' ', '') AS units, length(replace(clause, ' ', ''))::INTEGER AS n FROM clause"))
def sentences(spark: SparkSession, sf_dir: str) -> DataFrame:
    return text.sentences(shared(spark, sf_dir).clauses).select("sent_id", F.array_join("units", "").alias("units"), "n")


@query("gaps", with_(base.CLAUSES + ",\n" + base.gaps_cte("clause"), "SELECT * FROM gap"))
def gaps(spark: SparkSession, sf_dir: str) -> DataFrame:
    return text.gaps(text.sentences(shared(spark, sf_dir).clauses))


@query("gaps_of_names", "SELECT p_partkey::VARCHAR AS sent_id, ix, substr(u, ix, 1) AS x, substr(u, ix + 1, 1) AS y FROM (SELECT p_partkey, u, unnest(range(1, length(u)))::INTEGER AS ix FROM (SELECT p_partkey, regexp_replace(p_name, '\\s+', '', 'g') AS u FROM part))")
def gaps_of_names(spark: SparkSession, sf_dir: str) -> DataFrame:
    names = table(spark, sf_dir, "part").select(F.col("p_partkey").cast("string").alias("sent_id"), F.col("p_name").alias("clause"))
    return text.gaps(text.sentences(names)).select("sent_id", "ix", "x", "y")


@query("unigram_counts", with_(base.COUNTS, "SELECT x, r_x FROM uni"))
def unigram_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return shared(spark, sf_dir).unigrams


@query("bigram_counts", with_(base.COUNTS, "SELECT x, y, r_xy FROM bi"))
def bigram_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return shared(spark, sf_dir).bigrams


@query("mutual_information", with_(base.COUNTS, "SELECT x, y, round(log2((r_xy / n2) / ((ux.r_x / n1) * (uy.r_x / n1))), 6) AS mi FROM bi JOIN uni ux USING (x) JOIN (SELECT x AS y, r_x FROM uni) uy USING (y) CROSS JOIN tot WHERE x <> '^' AND y <> '$'"))
def mutual_information(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = shared(spark, sf_dir)
    return features.bigram_table(d.unigrams, d.bigrams).filter("mi IS NOT NULL").select("x", "y", F.round("mi", 6).alias("mi"))


@query("transition_variance", with_(base.COUNTS, "SELECT x, y, round(r_xy / r_x::DOUBLE, 6) AS ratio, round(r_xy / (r_x::DOUBLE * r_x), 9) AS var FROM bi JOIN uni USING (x)"))
def transition_variance(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = shared(spark, sf_dir)
    return features.bigram_table(d.unigrams, d.bigrams).select("x", "y", F.round("ratio", 6).alias("ratio"), F.round("var", 9).alias("var"))


@query(
    "t_score",
    with_(
        base.COUNTS + ",\n" + base.gaps_cte("clause"),
        f"SELECT sent_id, ix, t, CASE WHEN t > 0 THEN 'right' WHEN t < 0 THEN 'left' ELSE 'none' END AS binds FROM (SELECT g.sent_id, g.ix, round({base.t_sql(('a.r_xy', 'uv.r_x'), ('m.r_xy', 'ux.r_x'))}, 6) AS t FROM gap g LEFT JOIN bi a ON a.x = g.v AND a.y = g.x LEFT JOIN bi m ON m.x = g.x AND m.y = g.y LEFT JOIN uni uv ON uv.x = g.v LEFT JOIN uni ux ON ux.x = g.x)",
    ),
)
def t_score(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = shared(spark, sf_dir)
    at = features.looked_up(text.gaps(text.sentences(d.clauses)), d.pairs)
    t = F.round(features.t_score(F.col("l_ratio"), F.col("l_var"), F.col("m_ratio"), F.col("m_var")), 6)
    return at.select("sent_id", "ix", t.alias("t")).withColumn("binds", features.binding_side(F.col("t")))


def _dts(boundary: str):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        d = shared(spark, sf_dir)
        return d.features(d.clauses, boundary).select("sent_id", "ix", "dts")

    return run


for _name, _boundary in (("dts", "sentinel"), ("dts_zero", "zero"), ("dts_absent", "absent")):
    query(_name, with_(",\n".join([base.COUNTS, base.gaps_cte("clause"), base.features_cte(_boundary)]), "SELECT sent_id, ix, dts FROM feat"))(_dts(_boundary))


def _columns(*names: str):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        d = shared(spark, sf_dir)
        return d.features(d.clauses).select("sent_id", "ix", *names)

    return run


for _name, _cols in (("dictionary_bit", ("dict",)), ("frequency", ("freq",)), ("feature_vectors", ("mi", "dts", "dict", "freq"))):
    query(_name, with_(",\n".join([base.COUNTS, base.gaps_cte("clause"), base.features_cte()]), f"SELECT sent_id, ix, {', '.join(_cols)} FROM feat"))(_columns(*_cols))


@query("lexicon", with_(base.COUNTS, "SELECT term, length(term)::INTEGER AS len, df FROM word WHERE length(term) >= 2 ORDER BY df DESC, term LIMIT 100"))
def lexicon_query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lexicon.build(shared(spark, sf_dir).statistics, 100)


@query("gold_grades", with_(base.COUNTS + ",\n" + base.grades_cte("clause"), "SELECT sent_id, ix, grade FROM grade"))
def gold_grades(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = shared(spark, sf_dir)
    return gold.grades(d.clauses, d.words)


@query("gold_two_class", with_(base.COUNTS + ",\n" + base.grades_cte("clause"), "SELECT sent_id, ix, CASE WHEN grade = 2 THEN 3 ELSE grade END AS grade FROM grade"))
def gold_two_class(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = shared(spark, sf_dir)
    return gold.two_class(gold.grades(d.clauses, d.words))


_ASSESSED = ",\n".join([base.COUNTS, *(base.grades_cte("train", c, f"g_{a}") for a, c in gold.ASSESSORS.items()), "said AS (" + " UNION ALL ".join(f"SELECT sent_id, ix, '{a}' AS assessor, grade FROM g_{a}" for a in gold.ASSESSORS) + ")"])


@query("adjudicated_grades", with_(_ASSESSED, "SELECT sent_id, ix, median(grade)::INTEGER AS grade FROM said GROUP BY sent_id, ix"))
def adjudicated_grades(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = shared(spark, sf_dir)
    return gold.adjudicated(d.parts["training"], d.words)


@query("annotator_agreement", with_(_ASSESSED, "SELECT count(*) AS sentences, count(*) FILTER (same) AS agreed, round(count(*) FILTER (same) / count(*)::DOUBLE, 6) AS rate FROM (SELECT sent_id, bool_and(same) AS same FROM (SELECT sent_id, ix, min(grade) = max(grade) AS same FROM said GROUP BY sent_id, ix) GROUP BY sent_id)"))
def annotator_agreement(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = shared(spark, sf_dir)
    rows = gold.grade_rows(d.parts["training"], d.words, gold.ASSESSORS)
    return metrics.agreement_of(rows, list(gold.ASSESSORS)) if rows is not None else metrics.agreement(gold.assess(d.parts["training"], d.words))


_TRAIN = ",\n".join([base.COUNTS, base.gaps_cte("train"), base.features_cte(), base.grades_cte("train"), "tg AS (SELECT * FROM feat JOIN grade USING (sent_id, ix))"])


_MICRO = "round({}.mi * 1000000)::BIGINT"


@query("rank_pairs", with_(_TRAIN, f"SELECT a.sent_id, count(*) AS n, sum({_MICRO.format('a')} - {_MICRO.format('b')})::BIGINT AS d_mi FROM tg a JOIN tg b ON a.sent_id = b.sent_id AND a.grade > b.grade GROUP BY a.sent_id"))
def rank_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Ordered pairs of each training sentence and the sum of their differences in mutual information, in millionths: whole
    numbers, so that sums are exact."""
    d = shared(spark, sf_dir)
    graded = d.graded(d.parts["training"]).withColumn("mi", F.round(F.col("mi") * 1_000_000))
    return ranker.pair_sums(graded, ("mi",)).select("sent_id", "n", F.col("d_mi").cast("long").alias("d_mi"))


@query("hinge_objective", with_(_TRAIN, "SELECT count(*) AS pairs, round(0.5 * 0.5 + avg(greatest(0, 1 - (0.5 * (a.mi - b.mi) + 0.5 * (a.dict - b.dict)))), 6) AS objective, round(0.5 - avg(CASE WHEN 1 - (0.5 * (a.mi - b.mi) + 0.5 * (a.dict - b.dict)) > 0 THEN a.mi - b.mi ELSE 0 END), 5) AS g_mi FROM tg a JOIN tg b ON a.sent_id = b.sent_id AND a.grade > b.grade"))
def hinge_objective(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = shared(spark, sf_dir)
    weights, use = {"mi": 0.5, "dict": 0.5}, ("mi", "dict")
    rows = d.lines(d.parts["training"], use, common={"grade": 5})
    h = ranker.hinge_of(rows, weights, use) if rows is not None else ranker.hinge(d.graded(d.parts["training"]), weights, use)
    return spark.createDataFrame([(h["pairs"], round(h["objective"], 6), round(h["gradient"]["mi"], 5))], "pairs long, objective double, g_mi double")


@query("ranker_fit")
def ranker_fit(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Weights of the training sentences by three solvers of one objective, and the objective each reaches."""
    d = shared(spark, sf_dir)
    train = d.graded(d.sample("train"))
    tagged, rows = d.tagged(), []
    scale = ranker.scales(train, features.NAMES, "standard")
    for solver in ("local", "planes", "svc"):
        m = d.trained() if solver == "local" else ranker.fit(train, solver=solver)
        value = tagged.objective(m, scale)
        rows += [(solver, f, w, value) for f, w in sorted(m.weights.items())]
    return spark.createDataFrame(rows, "solver string, feature string, weight double, objective double")


@query("gap_scores", with_(base.scored("clause"), "SELECT sent_id, ix, ias FROM scored"))
def gap_scores(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = shared(spark, sf_dir)
    return ranker.score(d.features(d.clauses), FIXED).select("sent_id", "ix", "ias")


@query("gap_ranks", with_(base.scored("clause"), "SELECT sent_id, ix, ias, row_number() OVER (PARTITION BY sent_id ORDER BY ias, ix)::INTEGER AS rank FROM scored"))
def gap_ranks(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = shared(spark, sf_dir)
    return ranker.rank(ranker.score(d.features(d.clauses), FIXED))


_TREE = base.scored("clause") + ",\n" + base.TREE


@query("cut_tree", with_(_TREE, "SELECT * FROM tree", True))
def cut_tree(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = shared(spark, sf_dir)
    return d.nodes(d.clauses).select("sent_id", F.explode("spans").alias("s")).select("sent_id", "s.*")


@query("cut_tree_arrow", with_(_TREE, "SELECT * FROM tree", True))
def cut_tree_arrow(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = shared(spark, sf_dir)
    return d.nodes(d.clauses).select("sent_id", F.explode("spans").alias("s")).select("sent_id", "s.*")


@query("cut_tree_rowlocal", with_(_TREE, "SELECT * FROM tree", True))
def cut_tree_rowlocal(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = shared(spark, sf_dir)
    out = rowlocal.spans(text.sentences(d.clauses), d.pairs, d.unigrams, d.bigrams, FIXED)
    return out.select("sent_id", F.explode("spans").alias("s")).select("sent_id", "s.*")


def _by_length(stop: int):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        d = shared(spark, sf_dir)
        return joined(d.cut(d.clauses, {"segments": ("span_len", stop)}))

    return run


for _stop in (2, 3, 4, 6):
    query(f"segments_len{_stop}", with_(_TREE + ",\n" + base.segments_cte(f"span_len > {_stop}", "clause"), "SELECT * FROM seg", True))(_by_length(_stop))


@query("segments_depth", with_(_TREE + ",\n" + base.segments_cte("depth < 2", "clause"), "SELECT * FROM seg", True))
def segments_depth(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = shared(spark, sf_dir)
    return joined(d.cut(d.clauses, {"segments": ("depth", 2)}))


_RANKED = base.scored("clause") + ",\ntree AS (SELECT sent_id, ix, ias, row_number() OVER (PARTITION BY sent_id ORDER BY ias, ix) AS r FROM scored),\n"


@query("segments_topk", with_(_RANKED + base.segments_cte("r <= 3", "clause"), "SELECT * FROM seg"))
def segments_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = shared(spark, sf_dir)
    got = tree.collect(ranker.score(d.features(d.clauses), FIXED), text.sentences(d.clauses))
    return joined(segment.by_cuts(got, 3))


@query("segments_threshold", with_(_RANKED + base.segments_cte("ias < 0", "clause"), "SELECT * FROM seg"))
def segments_threshold(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = shared(spark, sf_dir)
    got = tree.collect(ranker.score(d.features(d.clauses), FIXED), text.sentences(d.clauses))
    return joined(segment.by_threshold(got, 0.0))


@query("granularity_levels", with_(",\n".join([_TREE, *(base.segments_cte(f"span_len > {s}", "clause", f"seg{s}") for s in (2, 4, 8))]), " UNION ALL ".join(f"SELECT sent_id, {s} AS level, segments FROM seg{s}" for s in (2, 4, 8)), True))
def granularity_levels(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = shared(spark, sf_dir)
    levels = d.cut(d.clauses, {f"level{n}": ("span_len", n) for n in (2, 4, 8)})
    by = F.create_map(*(x for n in (2, 4, 8) for x in (F.lit(n), F.col(f"level{n}"))))
    return levels.select("sent_id", F.explode(by).alias("level", "s")).select("sent_id", "level", F.array_join("s", "/").alias("segments"))


@query(
    "stoplist_split",
    with_(base.CLAUSES, "SELECT sent_id, (row_number() OVER (PARTITION BY sent_id ORDER BY k) - 1)::INTEGER AS piece, p AS text FROM (SELECT sent_id, unnest(regexp_split_to_array(replace(clause, ' ', ''), '[ae]+')) AS p, generate_subscripts(regexp_split_to_array(replace(clause, ' ', ''), '[ae]+'), 1) AS k FROM clause) WHERE p <> ''"),
)
def stoplist_split(spark: SparkSession, sf_dir: str) -> DataFrame:
    return text.apply_stoplist(text.sentences(shared(spark, sf_dir).clauses), STOP).select("sent_id", "piece", F.array_join("units", "").alias("text"))


@query("novel_words", with_(_TREE + ",\n" + base.segments_cte("span_len > 6", "clause"), "SELECT term, count(*) AS n FROM (SELECT unnest(string_split(segments, '/')) AS term FROM seg) WHERE length(term) >= 2 AND term NOT IN (SELECT term FROM word WHERE df >= 2) GROUP BY term", True))
def novel_words(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = shared(spark, sf_dir)
    return segment.novel_words(d.cut(d.clauses, {"segments": ("span_len", 6)}), d.matching)


_COUNTS_M = base.COUNTS + ",\n" + base.MATCHING


def _matching(method: str):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        d = shared(spark, sf_dir)
        return joined(baselines.segment(text.sentences(d.clauses), d.matching, method))

    return run


query("fmm", with_(_COUNTS_M + ",\n" + base.matching_walk("clause"), "SELECT * FROM seg", True))(_matching("fmm"))
query("bmm", with_(_COUNTS_M + ",\n" + base.matching_walk("clause", False), "SELECT * FROM seg", True))(_matching("bmm"))
query(
    "bimm",
    with_(
        _COUNTS_M + ",\n" + base.matching_walk("clause", True, "f") + ",\n" + base.matching_walk("clause", False, "b"),
        "SELECT sent_id, CASE WHEN (nf, sf) < (nb, sb) THEN f ELSE b END AS segments FROM (SELECT f.sent_id, f.segments AS f, b.segments AS b, len(string_split(f.segments, '/')) AS nf, len(string_split(b.segments, '/')) AS nb, len(list_filter(string_split(f.segments, '/'), lambda w: length(w) = 1)) AS sf, len(list_filter(string_split(b.segments, '/'), lambda w: length(w) = 1)) AS sb FROM f JOIN b USING (sent_id))",
        True,
    ),
)(_matching("bimm"))
query("lattice")(_matching("lattice"))


@query("tagger")
def tagger(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = shared(spark, sf_dir)
    return joined(baselines.tagger(text.sentences(d.clauses), d.statistics))


@query("two_class")
def two_class(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Gaps of the test sentences that a two-class model of the training sentences cuts, with their grades."""
    d = shared(spark, sf_dir)
    test = d.graded(d.sample("A"))
    return baselines.two_class_cuts(baselines.two_class(d.graded(d.sample("train"))), test).join(test.select("sent_id", "ix", "grade"), ["sent_id", "ix"])


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Segments of the despaced part names at stop length 2, with mutual information as the strength."""
    names = table(spark, sf_dir, "part").select(F.md5("p_name").alias("sent_id"), F.lower("p_name").alias("clause")).distinct()
    sents = text.sentences(names)
    uni, bi = stats.unigrams(sents), stats.bigrams(sents)
    feats = features.assemble(text.gaps(sents), features.bigram_table(uni, bi), uni, bi)  # the whole tables of a small vocabulary
    scored = ranker.score(feats, workloads.MI_ONLY)
    return joined(segment.by_length(tree.spans(tree.collect(scored, sents)), 2))
