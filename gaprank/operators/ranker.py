"""The linear pairwise ranker: fit on ordered pairs of gaps, then a weighted sum of features."""

from __future__ import annotations

import json
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from .features import NAMES


@dataclass
class GapModel:
    """Weights on raw features (scaling is folded in) and how they were fitted."""

    weights: dict[str, float]
    params: dict = field(default_factory=dict)

    def to_json(self) -> str:
        return json.dumps({"weights": self.weights, "params": self.params}, sort_keys=True)

    @classmethod
    def from_json(cls, text: str) -> GapModel:
        return cls(**json.loads(text))


def score(feats: DataFrame, model: GapModel) -> DataFrame:
    """feats with ias: one arithmetic expression with literal weights, inside code generation."""
    total = sum((F.lit(float(w)) * F.col(f) for f, w in sorted(model.weights.items())), F.lit(0.0))
    return feats.withColumn("ias", F.round(total, 6))


def rank(scored: DataFrame) -> DataFrame:
    """sent_id, ix, ias, rank: 1 is the weakest gap; ties leftmost first."""
    return scored.select("sent_id", "ix", "ias", F.row_number().over(W.partitionBy("sent_id").orderBy("ias", "ix")).alias("rank"))


def pairs(graded: DataFrame, scope: str = "sentence") -> DataFrame:
    """sent_id, i, j and differences d_<feature> of every pair with grade_i > grade_j, for the solver 'svc'.

    Their number is quadratic in a sentence: pair_sums counts them beforehand, and all other solvers and measures
    work without a pair.
    """
    if scope != "sentence":
        raise ValueError("pairs over all sentences are fitted without forming them: solver='planes'")
    a = graded.select("sent_id", F.col("ix").alias("i"), F.col("grade").alias("gi"), *(F.col(f).alias(f"i_{f}") for f in NAMES))
    b = graded.select("sent_id", F.col("ix").alias("j"), F.col("grade").alias("gj"), *(F.col(f).alias(f"j_{f}") for f in NAMES))
    return a.join(b, (a.sent_id == b.sent_id) & (F.col("gi") > F.col("gj"))).select(a.sent_id, "i", "j", *((F.col(f"i_{f}") - F.col(f"j_{f}")).cast("double").alias(f"d_{f}") for f in NAMES))


def pair_sums(graded: DataFrame, use: tuple[str, ...] = NAMES) -> DataFrame:
    """sent_id, n (ordered pairs) and the sums d_<feature> of their differences, from sums by grade: no pair is formed."""
    of = lambda g, x: F.sum(F.when(F.col("grade") == g, x).otherwise(F.lit(0)))
    per = graded.groupBy("sent_id").agg(*(of(g, F.lit(1)).alias(f"n{g}") for g in (1, 2, 3)), *(of(g, F.col(f).cast("double")).alias(f"{f}{g}") for f in use for g in (1, 2, 3)))
    n = lambda g: F.col(f"n{g}")
    ordered = ((2, 1), (3, 1), (3, 2))
    count = sum((n(h) * n(g) for h, g in ordered[1:]), n(2) * n(1))
    gain = lambda f: sum((F.col(f"{f}{h}") * n(g) - F.col(f"{f}{g}") * n(h) for h, g in ordered), F.lit(0.0))
    return per.select("sent_id", count.alias("n"), *(gain(f).alias(f"d_{f}") for f in use)).filter("n > 0")


def scales(feats: DataFrame, use: tuple[str, ...], scaling: str) -> dict[str, float]:
    """Divisor of each feature; one aggregate."""
    if scaling == "none":
        return {f: 1.0 for f in use}
    row = feats.agg(*(F.stddev_pop(F.col(f).cast("double")).alias(f) for f in use)).first()
    return {f: float(row[f] or 0) or 1.0 for f in use}


#: Roles of a gap in a pair: the stronger one by grade (up2, up3), or the weaker one (low1, low2).
ROLES = {"up2": (True, 2), "up3": (True, 3), "low1": (False, 1), "low2": (False, 2)}


def hinge(graded: DataFrame, weights: dict[str, float], use: tuple[str, ...] = NAMES, scope: str = "sentence", C: float = 1.0) -> dict:
    """Objective 1/2 |w|^2 + C / P * sum of hinges, and its subgradient, without forming a pair.

    A pair (i, j) with grade_i > grade_j loses if f_i - f_j < 1. Every gap stands at f as the weaker and at f - 1 as the
    stronger one; in that order running sums by grade count the pairs that it loses. scope 'sentence' sorts each sentence;
    'all' pairs the gaps of all sentences: equal strengths become one row, and running sums go through ranges of strength.
    """
    f = sum((F.lit(float(weights[n])) * F.col(n) for n in use), F.lit(0.0))
    g = F.col("grade")
    roles = F.filter(F.array(F.when(g >= 2, F.struct(F.lit(True).alias("up"), (F.col("f") - 1).alias("at"))), F.when(g <= 2, F.struct(F.lit(False).alias("up"), F.col("f").alias("at")))), lambda r: r.isNotNull())
    keys = ["sent_id"] if scope == "sentence" else []
    placed = graded.select(*keys, "grade", *use, f.alias("f")).select(*keys, "grade", *use, F.explode(roles).alias("r"))
    own = {r: (F.col("r.up") == up) & (g == grade) for r, (up, grade) in ROLES.items()}
    sums = [F.sum(own[r].cast("long")).alias(r) for r in ROLES] + [F.sum(F.when(own[r], F.col(x)).otherwise(0)).cast("double").alias(f"{r}_{x}") for r in ROLES for x in use]
    run = _running(placed.groupBy(*keys, F.col("r.at").alias("at")).agg(*sums), "sent_id" if keys else None)
    upto = lambda r: F.col(f"upto_{r}")
    beyond = lambda r: F.col(f"all_{r}") - upto(r) + F.col(r)
    lost = {"up3": -(beyond("low1") + beyond("low2")), "up2": -beyond("low1"), "low1": upto("up2") + upto("up3"), "low2": upto("up3")}
    total = lambda of: F.sum(sum((lost[r] * of(r) for r in list(ROLES)[1:]), lost["up2"] * of("up2")))
    pairs_ = F.sum(F.col("up3") * (F.col("all_low1") + F.col("all_low2")) + F.col("up2") * F.col("all_low1"))
    row = run.agg(pairs_.alias("p"), total(lambda r: F.col(r) * F.col("at")).alias("loss"), *(total(lambda r, x=x: F.col(f"{r}_{x}")).alias(x) for x in use)).first()
    p = max(1, row["p"] or 0)
    w_vec = np.array([weights[n] for n in use])
    return {"pairs": int(row["p"] or 0), "objective": 0.5 * float(w_vec @ w_vec) + C * float(row["loss"] or 0) / p, "gradient": {n: float(weights[n] + C * (row[n] or 0) / p) for n in use}}


def hinge_of(rows: DataFrame, weights: dict[str, float], use: tuple[str, ...] = NAMES, C: float = 1.0) -> dict:
    """hinge of sentences from rows of sent_id and arrays of features and grades: sums of each batch leave a task, no gap does."""

    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa

        for b in batches:
            lens = b.column("grade").value_lengths().to_numpy(zero_copy_only=False).astype(int)
            grade = b.column("grade").flatten().to_numpy(zero_copy_only=False).astype(int)
            if not len(grade):
                continue
            sent = np.repeat(np.arange(len(lens)), lens)
            of = lambda g: np.bincount(sent[grade == g], minlength=len(lens))
            p = int((of(3) * (of(1) + of(2)) + of(2) * of(1)).sum())
            x = {f: b.column(f).flatten().to_numpy(zero_copy_only=False).astype(float) for f in use}
            loss, slope = Tagged(sent, grade, x).risk(np.stack([x[f] for f in use], 1))(np.array([float(weights[f]) for f in use]))
            yield pa.RecordBatch.from_arrays([pa.array([p], pa.int64()), *(pa.array([float(v) * p]) for v in (loss, *slope))], names=["p", "loss", *use])

    row = rows.select(*use, "grade").mapInArrow(run, ", ".join(["p long", "loss double", *(f"{f} double" for f in use)])).agg(*(F.sum(c).alias(c) for c in ("p", "loss", *use))).first()
    p = max(1, row["p"] or 0)
    return {"pairs": int(row["p"] or 0), "objective": 0.5 * sum(float(weights[n]) ** 2 for n in use) + C * (row["loss"] or 0) / p, "gradient": {n: float(weights[n] + C * (row[n] or 0) / p) for n in use}}


#: Ranges of strength among which the running sums of scope 'all' are dealt.
RANGES = 64


def _running(rows: DataFrame, group: str | None) -> DataFrame:
    """rows of at and counts by role, with upto_<role> (sums up to the row's strength) and all_<role> (of the whole group)."""
    upto = lambda w, r: F.sum(r).over(w.orderBy("at").rowsBetween(W.unboundedPreceding, W.currentRow))
    if group:
        w = W.partitionBy(group)
        return rows.select("*", *(upto(w, r).alias(f"upto_{r}") for r in ROLES), *(F.sum(r).over(w).alias(f"all_{r}") for r in ROLES))
    cuts = sorted(set(rows.agg(F.percentile_approx("at", [k / RANGES for k in range(1, RANGES)], 10_000).alias("q")).first()["q"] or []))
    ranged = rows.withColumn("range", F.size(F.filter(F.array(*(F.lit(float(c)) for c in cuts)), lambda c: c <= F.col("at"))) if cuts else F.lit(0))
    totals = {r["range"]: [r[x] for x in ROLES] for r in ranged.groupBy("range").agg(*(F.sum(x).alias(x) for x in ROLES)).collect()}  # RANGES rows at most
    before, so_far = [], [0] * len(ROLES)
    for k in sorted(totals):
        before.append((k, *so_far))
        so_far = [a + b for a, b in zip(so_far, totals[k])]
    base = rows.sparkSession.createDataFrame(before, "range int, " + ", ".join(f"base_{r} long" for r in ROLES))
    w = W.partitionBy("range")
    out = ranged.join(F.broadcast(base), "range")
    return out.select(*rows.columns, *((F.col(f"base_{r}") + upto(w, r)).alias(f"upto_{r}") for r in ROLES), *(F.lit(n).alias(f"all_{r}") for r, n in zip(ROLES, so_far)))


#: Tagged gaps that the driver takes for the local solver, and pairs that 'svc' may form; tagging is manual work, so sets
#: are small. Larger ones are fitted by 'planes', which solves the same problem with neither.
LOCAL_GAPS, SVC_PAIRS = 200_000, 20_000_000


@dataclass
class Tagged:
    """A small tagged set in the driver's memory, for one fit or many: sentence numbers, grades, raw features."""

    sent: np.ndarray
    grade: np.ndarray
    x: dict[str, np.ndarray]

    @classmethod
    def of(cls, graded: DataFrame) -> Tagged:
        rows = graded.select("sent_id", "grade", *(F.col(f).cast("double").alias(f) for f in NAMES)).limit(LOCAL_GAPS + 1).toPandas()
        if len(rows) > LOCAL_GAPS:
            raise ValueError(f"more than {LOCAL_GAPS} gaps: use solver 'planes'")
        _, sent = np.unique(rows["sent_id"].to_numpy(str), return_inverse=True)
        return cls(sent, rows["grade"].to_numpy(int), {f: rows[f].to_numpy(float) for f in NAMES})

    def risk(self, x: np.ndarray):
        """w -> mean hinge over the pairs inside sentences and its subgradient, by one sort for each two grades."""
        parts, total = [], 0
        for hi, lo in ((2, 1), (3, 1), (3, 2)):
            own = np.flatnonzero((self.grade == hi) | (self.grade == lo))
            own = own[np.argsort(self.sent[own], kind="stable")]
            up, sent = self.grade[own] == hi, self.sent[own]
            begin = np.flatnonzero(np.concatenate(([True], np.diff(sent) != 0))) if len(own) else np.zeros(0, int)
            size = np.diff(np.append(begin, len(own)))
            lows = np.add.reduceat(~up, begin) if len(own) else np.zeros(0, int)
            total += int((np.add.reduceat(up, begin) * lows).sum()) if len(own) else 0
            parts.append((x[own], up, sent, np.repeat(begin, size), np.repeat(lows, size)))

        def at(w: np.ndarray) -> tuple[float, np.ndarray]:
            loss, slope = 0.0, np.zeros(x.shape[1])
            for xs, up, sent, begin, lows in parts:
                if not len(xs):
                    continue
                f = xs @ w - up
                order = np.lexsort((~up, f, sent))  # the order keeps sentences together; the higher grade first among equals
                u = up[order]
                h, l = np.cumsum(u), np.cumsum(~u)
                h0, l0 = np.concatenate(([0], h))[begin], np.concatenate(([0], l))[begin]
                lost = np.where(u, -(lows - (l - l0)), h - h0).astype(float)
                loss += float(lost @ f[order])
                slope += lost @ xs[order]
            return loss / max(1, total), slope / max(1, total)

        return at

    def objective(self, model: GapModel, scale: dict[str, float], C: float = 1000.0) -> float:
        """|w|^2 / 2C + mean hinge of a model, on features divided by `scale`."""
        use = list(model.weights)
        w = np.array([model.weights[f] * scale[f] for f in use])
        return float(w @ w) / (2 * C) + self.risk(np.stack([self.x[f] / scale[f] for f in use], 1))(w)[0]

    def fit(self, use: tuple[str, ...], C: float, scaling: str = "standard") -> GapModel:
        scale = {f: (float(self.x[f].std()) or 1.0) if scaling == "standard" and len(self.grade) else 1.0 for f in use}
        x = np.stack([self.x[f] / scale[f] for f in use], 1)
        w, objective = cutting_planes(self.risk(x), len(use), C)
        return GapModel({f: float(v) / scale[f] for f, v in zip(use, w)}, {"use": list(use), "C": C, "scaling": scaling, "solver": "local", "scope": "sentence", "objective": objective})


def _master(a: np.ndarray, b: np.ndarray, C: float, active: list[int]) -> tuple[np.ndarray, list[int], float]:
    """w that minimises |w|^2 / 2C + max_t (a_t w + b_t), the planes active there, and a bound from below.

    The dual lives on a simplex, and few planes are active, so it is solved on those by elimination; any point of
    the simplex bounds the minimum from below.
    """
    weight = np.zeros(len(b))
    weight[active] = 1 / len(active)
    for _ in range(50 * (len(b) + 1)):
        k = len(active)
        gram = C * a[active] @ a[active].T
        system = np.ones((k + 1, k + 1))
        system[:k, :k] = gram + np.eye(k) * max(1e-10 * float(np.trace(gram)) / k, 1e-12)  # planes may depend on each other
        system[k, k] = 0
        best = np.linalg.solve(system, np.append(b[active], 1.0))[:k]
        now = weight[active]
        if best.min() < -1e-12:  # go as far as the simplex allows, and drop the plane that stops it
            down = best < 0
            ratio = now[down] / (now - best)[down]
            now = np.maximum(now + float(ratio.min()) * (best - now), 0)
            now[np.flatnonzero(down)[int(np.argmin(ratio))]] = 0
            keep = now > 0
            active, weight = [t for t, ok in zip(active, keep) if ok], np.zeros(len(b))
            weight[active] = now[keep] / now[keep].sum()
            continue
        weight = np.zeros(len(b))
        weight[active] = np.maximum(best, 0) / np.maximum(best, 0).sum()
        w = -C * (weight @ a)
        value = a @ w + b
        top = int(np.argmax(value))
        if top in active or value[top] <= float(value[active].max()) + 1e-12:
            break
        active = [*active, top]
    w = -C * (weight @ a)
    return w, active, float(weight @ b) - float(w @ w) / (2 * C)


def cutting_planes(risk, d: int, C: float, steps: int = 150, gap: float = 1e-4) -> tuple[np.ndarray, float]:
    """Minimum of |w|^2 / 2 + C risk(w): every step adds the plane that touches the risk at the minimum of those before.

    risk(w) gives a convex loss and a subgradient. Returns the best w and |w|^2 / 2C + risk there; it ends when the planes prove
    that no w is better by more than `gap` of it.
    """
    w, best, best_w = np.zeros(d), float("inf"), np.zeros(d)
    a, b, active = np.zeros((0, d)), np.zeros(0), []
    for _ in range(steps):
        loss, slope = risk(w)
        value = float(w @ w) / (2 * C) + loss
        if value < best:
            best, best_w = value, w.copy()
        a, b = np.vstack([a, slope]), np.append(b, loss - float(slope @ w))
        w, active, lower = _master(a, b, C, active or [0])
        if best - lower <= gap * max(best, 1e-9):
            break
    return best_w, best


def fit(graded: DataFrame, use: tuple[str, ...] = NAMES, C: float = 1000.0, scaling: str = "standard", solver: str = "planes", scope: str = "sentence", steps: int = 150) -> GapModel:
    """Weights from graded gaps (sent_id, ix, features, grade).

    solver 'planes' adds cutting planes, each from one pass of hinge over the distributed gaps, and forms no pair; 'local' does
    the same in numpy for tagged sets of up to LOCAL_GAPS gaps; 'svc' trains Spark's linear support vector classifier on pair
    differences, half of them with the sign turned so that both classes occur, and hands over to 'planes' beyond SVC_PAIRS
    pairs. `C` is per pair: the loss is averaged over pairs, and 1/C weighs the norm.
    """
    if solver == "local":
        return Tagged.of(graded).fit(use, C, scaling)
    scale = scales(graded, use, scaling)
    scaled = graded.select("sent_id", "ix", "grade", *((F.col(f) / F.lit(scale[f]) if f in use else F.col(f)).cast("double").alias(f) for f in NAMES))
    scaled = (scaled.repartition("sent_id") if scope == "sentence" else scaled).persist()  # a sentence's steps need no shuffle then
    params = {"use": list(use), "C": C, "scaling": scaling, "solver": solver, "scope": scope}
    try:
        if solver == "svc" and (pair_sums(scaled, ()).agg(F.sum("n")).first()[0] or 0) > SVC_PAIRS:
            params["solver"] = solver = "planes"
        if solver == "svc":
            from pyspark.ml.classification import LinearSVC
            from pyspark.ml.feature import VectorAssembler

            d = pairs(scaled, scope)
            turn = F.pmod(F.xxhash64("sent_id", "i", "j"), F.lit(2)) == 0
            d = d.select(*(F.when(turn, -F.col(f"d_{f}")).otherwise(F.col(f"d_{f}")).alias(f) for f in use), F.when(turn, 0.0).otherwise(1.0).alias("label"))
            data = VectorAssembler(inputCols=list(use), outputCol="x").transform(d).select("x", "label").persist()
            try:
                svc = LinearSVC(featuresCol="x", labelCol="label", fitIntercept=False, standardization=False, regParam=1.0 / C, maxIter=min(steps, 50), tol=1e-7)
                w = svc.fit(data).coefficients.toArray()
            finally:
                data.unpersist()
        else:

            def risk(w: np.ndarray) -> tuple[float, np.ndarray]:
                h = hinge(scaled, dict(zip(use, w)), use, scope)
                return h["objective"] - 0.5 * float(w @ w), np.array([h["gradient"][n] for n in use]) - w

            w, params["objective"] = cutting_planes(risk, len(use), C, steps)
    finally:
        scaled.unpersist()
    return GapModel({f: float(x) / scale[f] for f, x in zip(use, w)}, params)
