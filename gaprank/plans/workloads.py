"""The experiments on the given tables: data sets, ablation, training size, stop length, overlaps, retrieval."""

from __future__ import annotations

from functools import cached_property

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import baselines, features, gold, lexicon, metrics, ranker, retrieval, segment, stats, text, tree
from ..sources.tables import table, titles
from . import rowlocal

#: Feature sets of the ablation, in its order.
FEATURE_SETS = {"MI": ("mi",), "DTS": ("dts",), "F": ("freq",), "MI+DTS": ("mi", "dts"), "MI+DTS+F": ("mi", "dts", "freq"), "MI+DTS+D": ("mi", "dts", "dict"), "MI+DTS+F+D": ("mi", "dts", "dict", "freq")}
#: Training clauses of the experiments; a bound of the fit alone, what is measured is whole.
TRAIN = 900
#: Weight of the loss against the norm, and the samples: all, and those that nothing was fitted to.
COST = 1000.0
SETS, TEST_SETS = ("train", "A", "B", "C"), ("A", "B", "C")
ALL = FEATURE_SETS["MI+DTS+F+D"]
#: Stop lengths of the mixed granularities of retrieval: the stop length of 2 for words of 1.59 characters is one of 6 for
#: words of 4.9 letters, as these tables have them; then twice and four times that.
LEVELS = (6, 12, 24)
#: Weights on raw features for queries that need a scorer but no training.
FIXED = ranker.GapModel({"mi": 1.0, "dts": 0.0503217, "dict": 0.5, "freq": 0.0001})
MI_ONLY = ranker.GapModel({"mi": 1.0})


class Data:
    """Everything the experiments share, from one folder of tables; built when first asked for.

    Only tables of counts are kept between uses (as many rows as distinct pairs or words), and release() drops them.
    """

    def __init__(self, spark: SparkSession, sf_dir: str):
        self.spark, self.sf_dir = spark, sf_dir
        self._made: dict = {}

    def _kept(self, name: str, build) -> DataFrame:
        df = self._made.get(name)
        if df is None:
            df = self._made[name] = build()
        level = df.storageLevel
        return df if level.useMemory or level.useDisk else df.persist()  # again, where someone has cleared the cache

    @cached_property
    def clauses(self) -> DataFrame:
        return text.clauses(table(self.spark, self.sf_dir, "documents"))

    @cached_property
    def set_b(self) -> DataFrame:
        return text.clauses(table(self.spark, self.sf_dir, "conversations").filter("role = 'user'"), lang_col=None)

    @cached_property
    def set_c(self) -> DataFrame:
        return text.clauses(table(self.spark, self.sf_dir, "benchmark"), lang_col=None)

    @cached_property
    def set_titles(self) -> DataFrame:
        return text.clauses(titles(table(self.spark, self.sf_dir, "pages")), "title", None)

    @cached_property
    def parts(self) -> dict[str, DataFrame]:
        held = self.set_b.select("sent_id").union(self.set_c.select("sent_id")).union(self.set_titles.select("sent_id"))
        return gold.splits(self.clauses, held)

    @property
    def statistics(self) -> DataFrame:
        return self.parts["statistics"]

    @property
    def unigrams(self) -> DataFrame:
        return self._kept("unigrams", lambda: stats.unigrams_of(self.bigrams))

    @property
    def counted(self) -> DataFrame:
        return self._kept("counted", lambda: stats.counted(self.statistics))

    @property
    def bigrams(self) -> DataFrame:
        return self._kept("bigrams", lambda: self.counted.filter("y IS NOT NULL").select("x", "y", F.col("n").alias("r_xy")))

    @property
    def words(self) -> DataFrame:
        return self.counted.filter("y IS NULL").select(F.col("x").alias("term"), F.length("x").alias("len"), F.col("n").alias("df"))

    @property
    def lexicon(self) -> DataFrame:
        return self._kept("lexicon", lambda: lexicon.top(self.words, 100))

    @property
    def matching(self) -> DataFrame:
        return self.words.filter("df >= 2")

    @property
    def pairs(self) -> DataFrame:
        return self._kept("pairs", lambda: features.bigram_table(self.unigrams, self.bigrams, lexicon.inner_bigrams(self.lexicon)))

    def sample(self, name: str, n: int | None = None) -> DataFrame:
        """Clauses of 'train' (the first TRAIN), 'A' (all test clauses), 'B', 'C' or 'titles'; the first n by sent_id where n is given."""
        whole, size = {"train": (lambda: self.parts["training"], TRAIN), "A": (lambda: self.parts["test"], None), "B": (lambda: self.set_b, None), "C": (lambda: self.set_c, None), "titles": (lambda: self.set_titles, None)}[name]
        size = n or size
        return gold.first(whole(), size) if size else whole()

    def tests(self, sets: tuple[str, ...]) -> DataFrame:
        """Clauses of several samples in one table; the sample's name leads sent_id, and set_of reads it."""
        out = None
        for s in sets:
            one = self.sample(s).select(F.concat_ws("|", F.lit(s), "sent_id").alias("sent_id"), "clause", "lang")
            out = one if out is None else out.unionByName(one)
        return out

    def features(self, clauses: DataFrame, boundary: str = "sentinel") -> DataFrame:
        return features.assemble(text.gaps(text.sentences(clauses)), self.pairs, self.unigrams, self.bigrams, boundary)

    def graded(self, clauses: DataFrame) -> DataFrame:
        rows = self.lines(clauses, features.NAMES, common={"grade": 5})
        if rows is None:
            return self.features(clauses).join(gold.grades(clauses, self.words), ["sent_id", "ix"])
        at = rows.select("sent_id", F.posexplode(F.arrays_zip(*features.NAMES, "grade")).alias("ix", "g"))
        return at.select("sent_id", (F.col("ix") + 1).alias("ix"), *(F.col("g")[f].alias(f) for f in features.NAMES), F.col("g")["grade"].cast("int").alias("grade"))

    def lines(self, clauses: DataFrame, want: tuple[str, ...] = (), model: ranker.GapModel | None = None, common: dict | None = None, cuts: dict | None = None) -> DataFrame | None:
        """rowlocal.lines of clauses: features, strengths, grades, nodes and segments of a sentence in its own row. None where a table
        is too large to be sent to every worker, or nothing was counted; the same rows then come from joins."""
        scorer = rowlocal.scorer_of(self.pairs, self.unigrams, self.bigrams, "sentinel", None)
        words = gold.known_words(self.words, min(common.values())) if common and scorer else None
        if scorer is None or common and words is None:
            return None
        return rowlocal.lines(clauses, want, scorer, model, words, common, cuts)

    def inverted(self, clauses: DataFrame, model: ranker.GapModel = FIXED) -> DataFrame:
        """metrics.inversions of clauses scored by a model."""
        rows = self.lines(clauses, ("inversions", "tied", "comparable"), model, {"grade": 5})
        if rows is None:
            return metrics.inversions(ranker.score(self.graded(clauses), model))
        return metrics.with_tau(rows.filter(F.size("grade") > 0).select("sent_id", "inversions", "tied", "comparable"))

    def cut(self, clauses: DataFrame, cuts: dict[str, tuple[str, int]], model: ranker.GapModel = FIXED) -> DataFrame:
        """sent_id and arrays of segments by name; cuts: the stop length ('span_len', n) or levels ('depth', n) of each."""
        rows = self.lines(clauses, (), model, cuts=cuts)
        if rows is not None:
            return rows
        spans, out = self.spans(clauses, model), None
        for name, (by, n) in cuts.items():
            one = (segment.by_length(spans, n) if by == "span_len" else segment.by_depth(spans, n)).select("sent_id", F.col("segments").alias(name))
            out = one if out is None else out.join(one, "sent_id")
        return out

    def collected(self, clauses: DataFrame, model: ranker.GapModel = FIXED) -> DataFrame:
        return tree.collect(ranker.score(self.features(clauses), model), text.sentences(clauses))

    def spans(self, clauses: DataFrame, model: ranker.GapModel = FIXED, how: str = "arrow") -> DataFrame:
        if how == "expressions":
            return tree.spans(self.collected(clauses, model), how)
        return rowlocal.spans(text.sentences(clauses), self.pairs, self.unigrams, self.bigrams, model)

    def nodes(self, clauses: DataFrame, model: ranker.GapModel = FIXED) -> DataFrame:
        """sent_id, spans of clauses."""
        rows = self.lines(clauses, ("spans",), model)
        return self.spans(clauses, model).select("sent_id", "spans") if rows is None else rows

    def bounded(self, clauses: DataFrame, model: ranker.GapModel = FIXED) -> DataFrame:
        """sent_id, span_len, grade of the gaps of clauses."""
        rows = self.lines(clauses, ("span_len",), model, {"grade": 5})
        if rows is None:
            at = self.spans(clauses, model).select("sent_id", F.explode("spans").alias("s")).select("sent_id", "s.ix", "s.span_len")
            return at.join(gold.grades(clauses, self.words), ["sent_id", "ix"]).select("sent_id", "span_len", "grade")
        return rows.select("sent_id", F.explode(F.arrays_zip("span_len", "grade")).alias("g")).select("sent_id", F.col("g")["span_len"].alias("span_len"), F.col("g")["grade"].cast("int").alias("grade"))

    def tagged(self, n: int = TRAIN) -> ranker.Tagged:
        """The tagged training sentences, in the driver's memory (a bound of the fit, see ranker.LOCAL_GAPS)."""
        name = ("tagged", n)
        if name not in self._made:
            self._made[name] = ranker.Tagged.of(self.graded(self.sample("train", n)))
        return self._made[name]

    def trained(self, use: tuple[str, ...] = ALL, n: int = TRAIN) -> ranker.GapModel:
        """The ranker fitted to the first n training clauses."""
        name = ("model", use, n)
        if name not in self._made:
            self._made[name] = self.tagged(n).fit(use, COST)
        return self._made[name]

    def release(self) -> None:
        for kept in self._made.values():
            if isinstance(kept, DataFrame):
                kept.unpersist()
        self._made.clear()


_shared: dict[tuple[str, str], Data] = {}


def shared(spark: SparkSession, sf_dir: str) -> Data:
    """The Data of a folder, shared by the queries of a session; asking for another folder releases it."""
    key = (spark.sparkContext.applicationId, sf_dir)
    if key not in _shared:
        forget()
        _shared[key] = Data(spark, sf_dir)
    return _shared[key]


def forget() -> None:
    """Release what shared() keeps."""
    for (app, _), data in list(_shared.items()):
        if data.spark.sparkContext._jsc is not None and data.spark.sparkContext.applicationId == app:
            data.release()
    _shared.clear()


def set_of(column: str = "sent_id"):
    return F.substring_index(column, "|", 1)


def scored_by(graded: DataFrame, models: dict[str, ranker.GapModel], label: str) -> DataFrame:
    """The gaps once for each model, with the model's name in column `label` and in sent_id, so that one query measures all."""
    total = lambda m: F.round(sum((F.lit(float(w)) * F.col(f) for f, w in sorted(m.weights.items())), F.lit(0.0)), 6)
    every = F.array(*(F.struct(F.lit(name).alias("name"), total(m).alias("ias")) for name, m in models.items()))
    out = graded.withColumn("set", set_of()).select("set", "sent_id", "ix", "grade", F.explode(every).alias("m"))
    return out.select(F.concat_ws("|", "m.name", "sent_id").alias("sent_id"), "ix", "grade", F.col("m.ias").alias("ias"), F.col("m.name").alias(label), "set")


def ablation(data: Data, sets=SETS, train_size: int = TRAIN, feature_sets: dict | None = None) -> DataFrame:
    """features, set, value, tied_pairs: rank precision of every feature set on every sample. Single features need no training."""
    models = {name: data.trained(use, train_size) if len(use) > 1 else ranker.GapModel({use[0]: 1.0}) for name, use in (feature_sets or FEATURE_SETS).items()}
    return metrics.rank_precision(scored_by(data.graded(data.tests(sets)), models, "features"), ["features", "set"]).select("features", "set", "value", "tied_pairs")


def size_sweep(data: Data, sizes=tuple(range(100, 1000, 100)), sets=SETS, use=FEATURE_SETS["MI+DTS+F+D"]) -> DataFrame:
    """size, set, value, tied_pairs: rank precision by number of training sentences; 'train' is all of the tagged set."""
    models = {str(n): data.trained(use, n) for n in sizes}
    out = metrics.rank_precision(scored_by(data.graded(data.tests(sets)), models, "size"), ["size", "set"])
    return out.select(F.col("size").cast("int").alias("size"), "set", "value", "tied_pairs")


def stop_lengths(data: Data, model: ranker.GapModel | None = None, sets=TEST_SETS, stops=tuple(range(2, 13))) -> DataFrame:
    """set, stop, cuts, right_strict, right_lenient, strict, lenient: boundary precision of the trained ranker by stop length."""
    clauses = data.tests(sets)
    return metrics.boundaries(data.bounded(clauses, model or data.trained()).withColumn("set", set_of()), list(stops), ["set"])


def segmented(data: Data, clauses: DataFrame, method: str, model: ranker.GapModel | None = None, stop: int = 2) -> DataFrame:
    """sent_id, segments by 'ranker', a matching baseline, 'lattice' or 'tagger'."""
    if method == "ranker":
        return data.cut(clauses, {"segments": ("span_len", stop)}, model or data.trained())
    if method == "tagger":
        return baselines.tagger(text.sentences(clauses), data.statistics)
    return baselines.segment(text.sentences(clauses), data.matching, method)


#: The segmenters that the ranker is compared with.
RIVALS = ("lattice", "tagger", "fmm", "bmm", "bimm")


def overlap_counts(data: Data, model: ranker.GapModel | None = None, sets=TEST_SETS, rivals=RIVALS, stop: int = 2) -> DataFrame:
    """set, method, cuts, crossings, sentences: overlaps always beside the number of cuts, which they depend on.

    Beside the ranker at its stop length, 'ranker@<rival>' is the ranker with as many cuts in every sentence as the rival
    makes there: its weakest gaps.
    """
    clauses, model = data.tests(sets), model or data.trained()
    words = metrics.gold_segments(clauses)
    found = {m: segmented(data, clauses, m, model, stop) for m in ("ranker", *rivals)}
    scored = data.collected(clauses, model)
    for m in rivals:
        k = found[m].select("sent_id", F.greatest(F.size("segments") - 1, F.lit(0)).alias("k"))
        found[f"ranker@{m}"] = segment.by_cuts(scored.join(k, "sent_id"), "k").select("sent_id", "segments")
    out = None
    for m, pred in found.items():
        one = metrics.crossings(pred, words).select(set_of().alias("set"), F.lit(m).alias("method"), "cuts", "crossings")
        out = one if out is None else out.unionByName(one)
    return metrics.summed(out, "set", "method")


def topics(data: Data) -> DataFrame:
    """qid, clause, whole: the first clause of an item is the query, the letters of all its text the relevance test."""
    items = table(data.spark, data.sf_dir, "benchmark")
    first = F.trim(F.get(F.split(F.lower("text"), text.BREAKS), F.lit(0)))
    whole = F.regexp_replace(F.lower("text"), r"[^\p{L}]+", "")
    return items.select(F.col("item_id").alias("qid"), first.alias("clause"), whole.alias("whole"))


def queries_of(data: Data, kind: str, levels=LEVELS, model: ranker.GapModel | None = None) -> DataFrame:
    """qid, level, segments: 'gold' words, 'char' units, 'fmm' segments, or 'ranker' segments at several levels."""
    top = topics(data).filter("clause <> ''")
    named = top.select(F.col("qid").cast("string").alias("sent_id"), "clause")
    back = lambda df, level: df.select(F.col("sent_id").cast("bigint").alias("qid"), F.lit(level).alias("level"), "segments")
    if kind == "gold":
        return back(named.select("sent_id", F.split("clause", " ").alias("segments")), 0)
    if kind == "char":
        return back(text.sentences(named).select("sent_id", F.col("units").alias("segments")), 0)
    if kind == "ranker":
        every = segment.levels(data.spans(named, model or data.trained()), list(levels))
        return every.select(F.col("sent_id").cast("bigint").alias("qid"), F.explode("levels").alias("level", "segments"))
    return back(baselines.segment(text.sentences(named), data.matching, kind), 0)


def collection(data: Data) -> DataFrame:
    return retrieval.collection(table(data.spark, data.sf_dir, "documents"))


def scores(data: Data, kind: str, model: str = "sd", mix: dict[int, float] | None = None) -> DataFrame:
    """qid, doc_id, score of the documents that a topic's cliques meet; the matches are kept, as both counts and scores need them."""
    coll = collection(data)
    wanted = retrieval.cliques(queries_of(data, kind), model)
    met = data._kept(("met", kind, model), lambda: retrieval.match_scan(coll, wanted))
    return retrieval.score(met, wanted, coll, model, mix=mix)


def search(data: Data, kind: str, model: str = "sd", k: int = 1000, mix: dict[int, float] | None = None) -> DataFrame:
    """qid, doc_id, score, rk of the best k documents of each topic."""
    return retrieval.topk(scores(data, kind, model, mix), k)


def retrieval_table(data: Data, kinds=("fmm", "ranker", "gold", "char"), model: str = "sd", k: int = 1000) -> DataFrame:
    """method, topics, map, r_precision, gmap over topics with a relevant document. All methods share one scan of the documents:
    the method's name leads the topic's id."""
    coll = collection(data)
    rel = retrieval.relevance(coll, topics(data).filter("clause <> ''"))
    named = lambda name, df: df.withColumn("qid", F.concat_ws("|", name, "qid"))
    wanted = None
    for kind in kinds:
        one = named(F.lit(kind), queries_of(data, kind))
        wanted = one if wanted is None else wanted.unionByName(one)
    wanted = retrieval.cliques(wanted, model)
    met = data._kept(("met", kinds, model), lambda: retrieval.match_scan(coll, wanted))
    found = retrieval.topk(retrieval.score(met, wanted, coll, model), k)
    every = rel.withColumn("kind", F.explode(F.array(*(F.lit(x) for x in kinds))))
    ap = metrics.average_precision(found, named(F.col("kind"), every).select("qid", "doc_id"))
    return metrics.summary(ap, by=[set_of("qid").alias("method")])
