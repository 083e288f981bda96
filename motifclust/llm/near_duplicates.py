"""Near-duplicate documents by bottom-k sketches of one hash function.

A document is its set of distinct 5-word shingles, each a 64-bit hash. Equal
sets form a class, and only class representatives go on. A representative
retains its K least hashes. Inverted lists of retained values generate pairs,
but first each class keeps only its rarest ones: a pair at the threshold shares
at least ``least_overlap`` of its retained values (the chance that it does not is
below 1e-8), so the rarest ``shared - least_overlap + 1`` of both must meet.
Pairs then pass an estimate on the union of both sketches and are confirmed by
the Jaccard index of the full sets.

No list is expanded into all its pairs. Its members are first held against two
hubs of the list (its least id, and the member that shares most values), and the
confirmed links give components. In a list that still has several, every member
is held against the star of the list: the best-linked member of the component
that most members belong to. That is linear, and it also says by which shingles
a member deviates from the star. Two members that both resemble the star, one of
them not enough for a link, are similar only if they share most deviations (see
``_deviating_pairs``), so lists of rare deviations find all such pairs: a large
group of near copies that differ each in its own way costs a few rows a member.
Only members that do not resemble the star of a list are held against the
members of its other components directly.

Defined results: null or wordless texts have an empty set and are linked with
nothing; rows that repeat a doc_id count as one document; a null doc_id never
names a component unless all copies have none (then it stays null and is kept).
Extra columns pass through ``drop_near_duplicates`` untouched.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..operators.components import connected_components
from ..scratch import discard, materialize
from .common import LOWER_ASCII, slices

SHINGLE = 5
PERCENT = 75
K = 96
#: Retained values that two sketches at the threshold share at least: P(fewer of 96 at 0.75 each) is 4e-9.
LEAST_OVERLAP = 46
#: Retained values that a member shares with a star that it resembles. It only decides which way finds its links.
NEAR_OVERLAP = 24
#: Ids that may be broadcast (8 bytes each) to pick the texts to verify; beyond it the pick is a shuffled join.
BROADCAST_IDS = 500_000


def shingle_set(text: bytes | None, size: int = SHINGLE) -> np.ndarray:
    """Sorted distinct 64-bit shingle hashes of a text; the whole sequence if it is shorter."""
    words = (text or b"").translate(LOWER_ASCII).split()
    if not words:
        return np.empty(0, np.uint64)
    digest = xxhash.xxh64_intdigest
    h = np.fromiter(map(digest, words), np.uint64, len(words))
    span = min(size, len(words))
    out = np.full(len(words) - span + 1, span, np.uint64)
    for k in range(span):
        out = (out ^ h[k : k + len(out)]) * np.uint64(0x9E3779B97F4A7C15)
        out ^= out >> np.uint64(29)
    out *= np.uint64(0xBF58476D1CE4E5B9)
    out ^= out >> np.uint64(32)
    return np.unique(out)


def set_digest(values: np.ndarray) -> bytes | None:
    return hashlib.blake2b(values.tobytes(), digest_size=16).digest() if len(values) else None


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", size: int = SHINGLE, k: int = K) -> DataFrame:
    """(doc_id, n, digest, sketch) of every document row."""

    def sketch(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in slices(batches, "text"):
            sets = [shingle_set(None if t is None else t.encode(), size) for t in part.column("text").to_pylist()]
            yield pa.RecordBatch.from_arrays(
                [
                    part.column("doc_id"),
                    pa.array([len(s) for s in sets], pa.int64()),
                    pa.array([set_digest(s) for s in sets], pa.binary()),
                    pa.array([s[:k].view(np.int64) for s in sets], pa.list_(pa.int64())),
                ],
                ["doc_id", "n", "digest", "sketch"],
            )

    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    return rows.mapInArrow(sketch, "doc_id long, n long, digest binary, sketch array<long>")


def _full_sets(docs: DataFrame, wanted: DataFrame, id_col: str, text_col: str, size: int) -> DataFrame:
    """(rep, members) for the classes in ``wanted`` (rep, digest)."""

    def sets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in slices(batches, "text"):
            rep, out = [], []
            for r, want, t in zip(*(part.column(c).to_pylist() for c in ("rep", "digest", "text")), strict=True):
                s = shingle_set(None if t is None else t.encode(), size)
                if set_digest(s) == want:
                    rep.append(r)
                    out.append(s.view(np.int64))
            yield pa.RecordBatch.from_arrays([pa.array(rep, pa.int64()), pa.array(out, pa.list_(pa.int64()))], ["rep", "members"])

    few = wanted.count() <= BROADCAST_IDS
    text = docs.select(F.col(id_col).cast("long").alias("rep"), F.col(text_col).alias("text"))
    rows = text.join(F.broadcast(wanted) if few else wanted, "rep").select("rep", "digest", "text")
    return rows.mapInArrow(sets, "rep long, members array<long>").dropDuplicates(["rep"])


def _similar_size(a: Column, b: Column, percent: int) -> Column:
    return 100 * F.least(a, b) >= percent * F.greatest(a, b)


def _least_overlap(n: Column, percent: int) -> Column:
    return F.least(F.lit(LEAST_OVERLAP), F.ceil(n * percent / 100.0).cast("int"))


def _union_estimate(a: Column, b: Column, k: int) -> Column:
    """Values of the union's bottom-k that both sketches hold."""
    low = F.slice(F.sort_array(F.array_union(a, b)), 1, k)
    return F.size(F.array_intersect(F.array_intersect(low, a), b))


def _measured(pairs: DataFrame, classes: DataFrame, docs: DataFrame, id_col: str, text_col: str, size: int, percent: int, k: int, least: int | None = None) -> tuple[DataFrame, DataFrame]:
    """(a, b, na, nb, common) of the pairs (a, b) that may be linked, or share ``least`` retained values, and the sets (rep, members) behind them."""
    side = lambda c: classes.select(F.col("rep").alias(c), F.col("n").alias(f"n{c}"), F.col("sketch").alias(f"s{c}"))
    kept = pairs.join(side("a"), "a").join(side("b"), "b")
    estimate = _union_estimate(F.col("sa"), F.col("sb"), k)
    if least is None:
        kept = kept.filter(_similar_size(F.col("na"), F.col("nb"), percent)).filter(estimate >= _least_overlap(F.greatest("na", "nb"), percent))
    else:
        kept = kept.filter(estimate >= F.least(F.lit(least), "na", "nb"))
    kept = materialize(kept.select("a", "b", "na", "nb"), "candidates")
    ids = kept.select(F.explode(F.array("a", "b")).alias("rep")).distinct()
    wanted = materialize(classes.join(ids, "rep", "left_semi").select("rep", "digest"), "wanted")
    sets = materialize(_full_sets(docs, wanted, id_col, text_col, size), "sets")
    full = kept.join(sets.select(F.col("rep").alias("a"), F.col("members").alias("ma")), "a").join(
        sets.select(F.col("rep").alias("b"), F.col("members").alias("mb")), "b"
    )
    common = F.size(F.array_intersect("ma", "mb")).cast("long")
    measured = materialize(full.select("a", "b", "na", "nb", common.alias("common")), "measured")
    discard(kept, wanted)
    return measured, sets


def _links(measured: DataFrame, percent: int) -> DataFrame:
    """The edges (src, dst) whose full sets are similar enough."""
    similar = 100 * F.col("common") >= percent * (F.col("na") + F.col("nb") - F.col("common"))
    return measured.filter(similar).select(F.col("a").alias("src"), F.col("b").alias("dst"))


def _deviating_pairs(near: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """Pairs (a, b) in different components ``c`` that may be linked, of members ``near`` (h, rep, c, n, nh, common) measured against the same star h.

    Let a member miss d shingles of the star, which has s, and hold m others; weigh it
    w = 100 d + percent m. Two members that share o of their deviations have in common
    s - d1 - d2 + o shingles, so a link needs (100 + percent) o >= w1 + w2 - (100 - percent) s.
    A member is linked with the star itself just if w <= (100 - percent) s. One of two
    members in different components is not, so o exceeds w / (100 + percent) of the
    other. With deviations in one order, rarest first, two members that share o of them
    share one within all but the last o - 1 of either, and the first they share leaves
    at least o - 1 behind it on both sides.
    """
    side = lambda c: sets.select(F.col("rep").alias(c), F.col("members").alias(f"m{c}"))
    missing, other, scale = F.col("nh") - F.col("common"), F.col("n") - F.col("common"), 100 + percent
    near = near.withColumns({"len": missing + other, "w": 100 * missing + percent * other, "slack": (100 - percent) * F.col("nh")})
    both = near.join(side("h"), "h").join(side("rep"), "rep")
    differing = F.concat(F.array_except("mh", "mrep"), F.array_except("mrep", "mh"))
    every = materialize(both.select("h", "rep", "c", "len", "w", "slack", F.explode(differing).alias("e")), "deviations")
    often = materialize(every.groupBy("h", "e").agg(F.count("*").alias("df")).filter("df > 1"), "often")
    mine = Window.partitionBy("h", "rep")
    ranked = every.join(often, ["h", "e"]).withColumn("p", F.row_number().over(mine.orderBy("df", "e")) + F.col("len") - F.count("*").over(mine))
    least = F.when(F.col("w") > F.col("slack"), F.greatest(F.lit(1), F.ceil((F.col("w") - F.col("slack")) / scale))).otherwise(F.floor(F.col("w") / scale) + 1)
    lists = ranked.filter(F.col("p") <= F.col("len") - least + 1)
    lists = materialize(lists.select("h", "e", "rep", "c", "w", "slack", (F.col("w") > F.col("slack")).alias("far"), (F.col("len") - F.col("p")).alias("behind")), "deviating")
    x, y = lists.alias("x"), lists.alias("y")
    met = x.join(
        y,
        (F.col("x.h") == F.col("y.h")) & (F.col("x.e") == F.col("y.e")) & (F.col("x.rep") < F.col("y.rep")) & (F.col("x.c") != F.col("y.c")) & (F.col("x.far") | F.col("y.far"))
        & (scale * (F.least("x.behind", "y.behind") + 1) >= F.col("x.w") + F.col("y.w") - F.col("x.slack")),
    )
    pairs = materialize(met.select(F.col("x.rep").alias("a"), F.col("y.rep").alias("b")).distinct(), "deviating_pairs")
    discard(every, often, lists)
    return pairs


def near_duplicates(
    docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", size: int = SHINGLE, percent: int = PERCENT, k: int = K
) -> DataFrame:
    """One row per document row: doc_id, n_shingles, component_id, kept."""
    prints = materialize(fingerprints(docs, id_col, text_col, size, k), "prints")
    classes = prints.filter("digest IS NOT NULL").groupBy("digest").agg(
        F.min("doc_id").alias("rep"), F.first("n").alias("n"), F.first("sketch").alias("sketch")
    )
    classes = materialize(classes, "classes")
    named = classes.filter("rep IS NOT NULL")
    measured = lambda pairs, least=None: _measured(pairs, named, docs, id_col, text_col, size, percent, k, least)

    values = named.select("rep", F.explode("sketch").alias("v"))
    often = values.groupBy("v").agg(F.count("*").alias("df")).filter("df > 1")
    shared = values.join(often, "v")
    by_rep = Window.partitionBy("rep")
    ranked = shared.select("*", F.count("*").over(by_rep).alias("s"), F.row_number().over(by_rep.orderBy("df", "v")).alias("r"))
    ranked = ranked.join(named.select("rep", "n"), "rep")
    lists = materialize(ranked.filter(F.col("r") <= F.col("s") - _least_overlap(F.col("n"), percent) + 1).select("v", "rep", "n", "s"), "lists")

    # every member against two hubs of its list
    hubs = lists.groupBy("v").agg(
        F.min(F.struct("rep", "n")).alias("h1"), F.max(F.struct("s", "rep", "n")).alias("h2"), F.count("*").alias("c")
    ).filter("c > 1").select("v", F.explode(F.array(F.struct("h1.rep", "h1.n"), F.struct("h2.rep", "h2.n"))).alias("h"))
    hubs = materialize(hubs, "hubs")
    starred = lists.join(hubs, "v").filter(F.col("h.rep") != F.col("rep")).filter(_similar_size(F.col("n"), F.col("h.n"), percent))
    first = materialize(starred.select(F.least("rep", "h.rep").alias("a"), F.greatest("rep", "h.rep").alias("b")).distinct(), "first")
    tried, sets = measured(first)
    discard(sets)
    links = _links(tried, percent)
    parts = materialize(connected_components(links), "parts")

    # every member of a list that has several components against the star of the list
    of_part = lambda parts: F.broadcast(parts) if parts.count() <= BROADCAST_IDS else parts
    placed = lists.join(of_part(parts.withColumnRenamed("node", "rep")), "rep", "left").select("v", "rep", "n", F.coalesce("component", "rep").alias("c"))
    degree = links.select(F.explode(F.array("src", "dst")).alias("node")).groupBy("node").agg(F.count("*").alias("d"))
    stars = parts.join(degree, "node").groupBy("component").agg(F.max(F.struct("d", "node")).alias("star")).select(F.col("component").alias("c"), F.col("star.node").alias("h"))
    most = placed.groupBy("v", "c").agg(F.count("*").alias("m")).groupBy("v").agg(F.max(F.struct("m", "c")).alias("top"), F.count("*").alias("parts"))
    most = most.filter("parts > 1").select("v", F.col("top.c").alias("c")).join(stars, "c", "left").select("v", F.coalesce("h", "c").alias("h"))
    most = materialize(most, "most")
    several = materialize(lists.join(most, "v").select("v", "h", "rep", "n"), "several")
    spokes = several.filter("h != rep").select(F.col("h").alias("a"), F.col("rep").alias("b")).distinct()
    spoken, star_sets = measured(spokes, NEAR_OVERLAP)
    links = links.union(_links(spoken, percent))
    parts = materialize(connected_components(links), "parts")

    # what is still apart: members that resemble the star by their deviations, others directly
    parted = of_part(parts.withColumnRenamed("node", "rep"))
    several = several.join(parted, "rep", "left").select("v", "h", "rep", "n", F.coalesce("component", "rep").alias("c"))
    apart = several.groupBy("v").agg(F.min("c").alias("lo"), F.max("c").alias("hi")).filter("lo < hi").select("v")
    several = materialize(several.join(materialize(apart, "apart"), "v"), "several")
    held = several.select("h", "rep", "c").distinct()
    near = held.join(spoken.select(F.col("a").alias("h"), F.col("b").alias("rep"), F.col("na").alias("nh"), F.col("nb").alias("n"), "common"), ["h", "rep"])
    near = materialize(near, "near")
    by_deviation = _deviating_pairs(near, star_sets, percent)
    resembles = near.select("h", "rep", F.lit(True).alias("near")).union(several.select("h", F.col("h").alias("rep"), F.lit(True).alias("near")).distinct())
    tops = several.select("h").distinct().join(parted.withColumnRenamed("rep", "h"), "h", "left").select("h", F.coalesce("component", "h").alias("top"))
    tops = materialize(tops, "tops")
    several = materialize(several.join(tops, "h").join(resembles, ["h", "rep"], "left").select("v", "rep", "n", "c", "top", F.coalesce("near", F.lit(False)).alias("near")), "several")
    outside = several.filter("c != top").select("v", F.col("rep").alias("x"), F.col("n").alias("xn"), F.col("c").alias("xc"), F.col("near").alias("xnear"))
    crossed = outside.join(several, "v").filter((F.col("c") != F.col("xc")) & ((F.col("c") == F.col("top")) | (F.col("x") < F.col("rep"))) & ~(F.col("near") & F.col("xnear")))
    crossed = crossed.filter(_similar_size(F.col("n"), F.col("xn"), percent))
    second = crossed.select(F.least("rep", "x").alias("a"), F.greatest("rep", "x").alias("b")).union(by_deviation).distinct()
    second = materialize(second.join(tried.select("a", "b"), ["a", "b"], "left_anti"), "second")
    if not second.isEmpty():
        more, sets = measured(second)
        parts = materialize(connected_components(links.union(_links(more, percent))), "parts")
        discard(sets, more)
    discard(lists, hubs, first, most, several, near, by_deviation, second, star_sets, tried, spoken)

    final = classes.select("digest", "rep").join(parts.withColumnRenamed("node", "rep"), "rep", "left")
    final = final.select("digest", F.coalesce("component", "rep").alias("component"))
    out = prints.select("doc_id", "n", "digest").join(final, "digest", "left")
    component = F.when(F.col("digest").isNull(), F.col("doc_id")).otherwise(F.col("component"))
    return out.select("doc_id", F.col("n").alias("n_shingles"), component.alias("component_id"), F.col("doc_id").eqNullSafe(component).alias("kept"))


def drop_near_duplicates(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", size: int = SHINGLE, percent: int = PERCENT) -> DataFrame:
    """The documents, all columns, that name their component."""
    gone = near_duplicates(docs, id_col=id_col, text_col=text_col, size=size, percent=percent).filter("NOT kept AND doc_id IS NOT NULL")
    gone = gone.select(F.col("doc_id").alias("__gone_id")).distinct()
    return docs.join(gone, F.col(id_col) == F.col("__gone_id"), "left_anti")
