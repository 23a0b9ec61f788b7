"""Representative values: columns to signatures, signatures to clusters, clusters to samples."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from exemplar.functions.pattern import TAU, distance_lower_bound, pattern_distance, pattern_signature, punct_lower_bound, punct_sequence
from exemplar.operators.graph import connected_components
from exemplar.storage import importable, materialize


def collect_columns(tables: dict[str, DataFrame]) -> DataFrame:
    """``value_corpus(source_table, source_col, value, n)``: the distinct values of every string column."""
    out = None
    for name, df in tables.items():
        for c in [c for c, t in df.dtypes if t == "string"]:
            one = df.groupBy(F.col(c).alias("value")).agg(F.count("*").alias("n")).where("value is not null")
            one = one.select(F.lit(name).alias("source_table"), F.lit(c).alias("source_col"), "value", "n")
            out = one if out is None else out.unionByName(one)
    return out


def prune_long_text(corpus: DataFrame, max_avg_chars: float = 64, max_chars: int = 256) -> DataFrame:
    """Leave out columns of long text; the list of columns kept is as small as the schema."""
    keep = corpus.groupBy("source_table", "source_col").agg(F.avg(F.length("value")).alias("a"), F.max(F.length("value")).alias("m")).where((F.col("a") <= max_avg_chars) & (F.col("m") <= max_chars))
    return corpus.join(F.broadcast(keep.select("source_table", "source_col")), ["source_table", "source_col"], "left_semi")


def signatures(corpus: DataFrame) -> DataFrame:
    """One row per pattern with its number of values and columns and its smallest value; combined before the shuffle."""
    sig = corpus.select("value", F.concat_ws(".", "source_table", "source_col").alias("src"), pattern_signature(F.col("value")).alias("signature"))
    return sig.groupBy("signature").agg(F.count("*").alias("n_values"), F.count_distinct("src").alias("n_columns"), F.min("value").alias("exemplar")).withColumn("sig_hash", F.xxhash64("signature"))


def dedup_within_column(corpus: DataFrame) -> DataFrame:
    """One value for each pattern of a column."""
    return corpus.groupBy("source_table", "source_col", pattern_signature(F.col("value")).alias("signature")).agg(F.min("value").alias("value"), F.sum("n").alias("n"))


def near_signatures(sigs: DataFrame, tau: float = TAU) -> DataFrame:
    """``(a, b, distance)`` for pairs of signatures within ``tau``.

    A distance under ``tau`` needs lengths within a factor, so signatures meet only in neighbouring bands of length, and
    marks that are nearly the same: sequences too short for a mark without a partner meet only where their marks are the
    same, as a multiset. Longer ones meet within their bands; bounds by lengths and marks come before any alignment.
    """
    importable(sigs.sparkSession)
    seq = punct_sequence(F.col("exemplar"))
    base = sigs.select("sig_hash", "signature", seq.alias("seq"), F.size(seq).alias("len")).where("len > 0")
    band = F.floor(F.log("len") / F.log(F.lit(1 / (1 - tau)))).cast("int")
    marks = F.xxhash64(F.sort_array(F.filter(F.transform("seq", lambda e: e["ch"]), lambda c: c.isNotNull())))
    # One mark without a partner costs 2 / (p + q + 1), with q at most p / (1 - tau).
    long = F.lit(2.0) <= F.lit(tau) * (F.col("len") * (1 + 1 / (1 - tau)) + 1)
    base = materialize(base.withColumn("band", band).withColumn("marks", marks).withColumn("long", long), "shapes")
    left = base.select(*[F.col(c).alias(f"a_{c}") for c in base.columns])
    right = base.withColumn("meet", F.explode(F.array(F.col("band") - 1, F.col("band"), F.col("band") + 1))).select(*[F.col(c).alias(f"b_{c}") for c in [*base.columns, "meet"]])
    close = (F.col("a_band") == F.col("b_meet")) & (F.col("a_sig_hash") < F.col("b_sig_hash"))
    met = left.join(right, close & (F.col("a_marks") == F.col("b_marks")))
    met = met.unionByName(left.where("a_long").join(right.where("b_long"), close & (F.col("a_marks") != F.col("b_marks"))))
    met = met.where(F.greatest(distance_lower_bound(F.col("a_seq"), F.col("b_seq")), punct_lower_bound(F.col("a_seq"), F.col("b_seq"))) <= tau)
    near = met.select(F.col("a_sig_hash").alias("a"), F.col("b_sig_hash").alias("b"), pattern_distance(F.col("a_signature"), F.col("b_signature")).alias("distance"))
    return near.where(F.col("distance") <= tau)


def _leaders(near: DataFrame, sigs: DataFrame) -> DataFrame:
    """``(a, lead)`` for signatures that follow: one greedy pass from the most frequent on, in rounds.

    A signature leads once all more frequent ones near it follow, and follows once one of them leads.
    """
    both = near.select("a", "b").unionByName(near.select(F.col("b").alias("a"), F.col("a").alias("b")))
    size = sigs.select("sig_hash", "n_values")
    arcs = both.join(size.select(F.col("sig_hash").alias("b"), F.col("n_values").alias("bn")), "b").join(size.select(F.col("sig_hash").alias("a"), F.col("n_values").alias("an")), "a")
    arcs = materialize(arcs.where((F.col("bn") > F.col("an")) | ((F.col("bn") == F.col("an")) & (F.col("b") < F.col("a")))).select("a", "b", "bn"), "arcs")
    open_, done = arcs, arcs.select("a").limit(0)
    while not open_.isEmpty():
        leads = open_.select("b").distinct().join(open_.select(F.col("a").alias("b")).distinct(), "b", "left_anti")
        follow = materialize(open_.join(leads, "b").select("a").distinct(), "followers")
        open_ = materialize(open_.join(follow, "a", "left_anti").join(follow.select(F.col("a").alias("b")), "b", "left_anti"), "arcs")
        done = done.unionByName(follow)
    led = arcs.join(done.select(F.col("a").alias("b")), "b", "left_anti")
    return led.groupBy("a").agg(F.max_by("b", F.struct("bn", F.negative("b"))).alias("lead"))


def _complete(near: DataFrame, sigs: DataFrame) -> DataFrame:
    """``(sig_hash, cluster_id)``: the nearest two clusters merge while all their pairs are within ``tau``.

    Clusters that are each other's nearest merge in the same round; ties go to the smaller ids.
    """
    links = materialize(near.select("a", "b", "distance"), "linkage")
    member = materialize(sigs.select("sig_hash", F.col("sig_hash").alias("cluster_id")), "members")
    while not links.isEmpty():
        both = links.unionByName(links.select(F.col("b").alias("a"), F.col("a").alias("b"), "distance"))
        rank = F.struct("distance", F.least("a", "b").alias("lo"), F.greatest("a", "b").alias("hi"))
        best = both.groupBy("a").agg(F.min(rank).alias("best")).select("a", "best.lo", "best.hi")
        pairs = best.groupBy("lo", "hi").agg(F.count("*").alias("n")).where("n = 2")
        moved = materialize(pairs.select(F.col("hi").alias("old"), F.col("lo").alias("new")), "moved")
        twice = moved.select("new").withColumn("parts", F.lit(2))
        member = materialize(member.join(moved, F.col("cluster_id") == F.col("old"), "left").select("sig_hash", F.coalesce("new", "cluster_id").alias("cluster_id")), "members")
        for end in ("a", "b"):
            links = links.join(moved, F.col(end) == F.col("old"), "left").withColumn(end, F.coalesce("new", end)).drop("old", "new")
        links = links.where("a <> b").groupBy(F.least("a", "b").alias("x"), F.greatest("a", "b").alias("y")).agg(F.max("distance").alias("distance"), F.count("*").alias("n"))
        for end in ("x", "y"):
            links = links.join(twice.select(F.col("new").alias(end), F.col("parts").alias(f"parts_{end}")), end, "left")
        whole = F.col("n") == F.coalesce("parts_x", F.lit(1)) * F.coalesce("parts_y", F.lit(1))
        links = materialize(links.where(whole).select(F.col("x").alias("a"), F.col("y").alias("b"), "distance"), "linkage")
    return member


def _average(near: DataFrame, sigs: DataFrame, tau: float) -> DataFrame:
    """``(sig_hash, cluster_id)``: the nearest two clusters merge while the mean distance of their pairs is within ``tau``.

    Pairs that are no links count as 1, the largest distance there is, so only links are ever joined. Clusters that are
    each other's nearest merge in the same round; ties go to the smaller ids.
    """
    links = materialize(near.select("a", "b", F.col("distance").alias("total"), F.lit(1).cast("long").alias("n")), "linkage")
    member = materialize(sigs.select("sig_hash", F.col("sig_hash").alias("cluster_id")), "members")
    while True:
        size = member.groupBy("cluster_id").agg(F.count("*").alias("size"))
        sized = links.join(size.select(F.col("cluster_id").alias("a"), F.col("size").alias("sa")), "a").join(size.select(F.col("cluster_id").alias("b"), F.col("size").alias("sb")), "b")
        pairs = F.col("sa") * F.col("sb")
        mean = sized.withColumn("distance", (F.col("total") + (pairs - F.col("n"))) / pairs).where(F.col("distance") <= tau)
        both = mean.select("a", "b", "distance").unionByName(mean.select(F.col("b").alias("a"), F.col("a").alias("b"), "distance"))
        rank = F.struct("distance", F.least("a", "b").alias("lo"), F.greatest("a", "b").alias("hi"))
        best = both.groupBy("a").agg(F.min(rank).alias("best")).select("a", "best.lo", "best.hi")
        moved = materialize(best.groupBy("lo", "hi").agg(F.count("*").alias("k")).where("k = 2").select(F.col("hi").alias("old"), F.col("lo").alias("new")), "moved")
        if moved.isEmpty():
            return member
        member = materialize(member.join(moved, F.col("cluster_id") == F.col("old"), "left").select("sig_hash", F.coalesce("new", "cluster_id").alias("cluster_id")), "members")
        for end in ("a", "b"):
            links = links.join(moved, F.col(end) == F.col("old"), "left").withColumn(end, F.coalesce("new", end)).drop("old", "new")
        links = links.where("a <> b").groupBy(F.least("a", "b").alias("x"), F.greatest("a", "b").alias("y")).agg(F.sum("total").alias("total"), F.sum("n").alias("n"))
        links = materialize(links.select(F.col("x").alias("a"), F.col("y").alias("b"), "total", "n"), "linkage")


def cluster_patterns(sigs: DataFrame, tau: float = TAU, linkage: str = "single") -> DataFrame:
    """``(sig_hash, cluster_id)``. ``single``: components of pairs within ``tau``; ``leader``: from the most frequent
    signature on, each joins the most frequent leader within ``tau`` or leads; ``complete``: agglomeration in which all
    members of a cluster lie within ``tau``; ``average``: agglomeration in which they do so on average. Signatures of empty
    values are clusters of their own; an empty table gives an empty result."""
    near = near_signatures(sigs, tau)
    if linkage == "single":
        parts = connected_components(near, "a", "b")
        return sigs.select("sig_hash").join(parts, F.col("sig_hash") == F.col("node"), "left").select("sig_hash", F.coalesce("component", "sig_hash").alias("cluster_id"))
    if linkage == "leader":
        top = _leaders(near, sigs)
        return sigs.select("sig_hash").join(top, F.col("sig_hash") == F.col("a"), "left").select("sig_hash", F.coalesce("lead", "sig_hash").alias("cluster_id"))
    if linkage == "complete":
        return _complete(near, sigs)
    if linkage == "average":
        return _average(near, sigs, tau)
    raise ValueError(linkage)


def sample_representatives(corpus: DataFrame, clusters: DataFrame, per_cluster: int = 20, seed: int = 42) -> DataFrame:
    """Up to ``per_cluster`` values of each cluster, by a keyed hash: the same at every run."""
    valued = corpus.select("value").distinct().withColumn("sig_hash", F.xxhash64(pattern_signature(F.col("value")))).join(clusters, "sig_hash")
    order = F.row_number().over(Window.partitionBy("cluster_id").orderBy(F.xxhash64(F.lit(seed), "value"), "value"))
    return valued.withColumn("rank", order).where(F.col("rank") <= per_cluster).drop("rank")


def cluster_report(sigs: DataFrame, clusters: DataFrame, top: int = 30) -> DataFrame:
    """The largest clusters with a representative: the value of the most frequent pattern."""
    both = sigs.join(clusters, "sig_hash")
    out = both.groupBy("cluster_id").agg(F.sum("n_values").alias("size"), F.count("*").alias("patterns"), F.max_by("exemplar", F.struct("n_values", "exemplar")).alias("representative"))
    return out.orderBy(F.desc("size"), "representative").limit(top)


def count_naive_executions(corpus: DataFrame, representatives: DataFrame, n_functions: int) -> DataFrame:
    """``(n_values, n_representatives, naive_calls, calls)``: calls of running every function on every value, beside those
    that representatives leave. A count, never carried out."""
    n, m = corpus.agg(F.count("*").alias("n_values")), representatives.agg(F.count("*").alias("n_representatives"))
    return n.crossJoin(m).select("n_values", "n_representatives", (F.col("n_values") * n_functions).alias("naive_calls"), (F.col("n_representatives") * n_functions).alias("calls"))
