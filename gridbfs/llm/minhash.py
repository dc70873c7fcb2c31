"""Near duplicates through an inverted join of MinHash coordinates.

1. Signatures: ``COORDINATES`` minima over the distinct word shingles of a text.
   Documents whose shingle sets are equal fold into one class (128-bit
   fingerprint and size), so copies cost nothing further.
2. Postings: a class is posted under (coordinate, value).  Of the first
   ``POSTED`` coordinates two texts at the threshold agree in at least ``t``
   (binomial bound, missed with probability below ``MISS``), so by the
   pigeonhole rule they share one of each text's ``POSTED - t + 1`` rarest
   values.  Only those are posted, and values seen once are skipped: long
   lists of common values are not merged unless they must be.
3. Stars, in two rounds: in each list every member is compared with leaders
   (the smallest id; then the first eight by hash, where components still
   differ).  Collisions are counted over all coordinates, and pairs above the
   match threshold are confirmed on the full shingle sets.  Confirmed pairs
   join components.  Lists of at most nine members are settled by this.
4. Rest: members of longer lists in different components.  Each is written as
   its difference from a pivot, the most central member of its list.  With
   R = pivot - x, the intersection of x and y is at least |pivot| - |Rx| - |Ry|
   and exceeds that by the size of the intersection of their differences.  So
   members that are linked for sure hang on the one with the smallest loss, and
   every other link needs a known number of common elements in the differences:
   they are posted under their rarest elements that another component has,
   and only as many as that number leaves possible.  Links inside a component
   cannot change the answer and are not enumerated.

Sets are of 64-bit hashes of shingles, over which every confirmation is exact.

Defined cases: null and empty texts, and texts without words, have no shingles
and are linked with nothing; a null id gets a null component and is kept; rows
that share an id are one node (kept alike); an empty table gives an empty
result.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator
from functools import lru_cache
from math import comb

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from gridbfs.llm.common import doc_text, join_by_keys
from gridbfs.llm.hashing import CHUNK_BYTES, chunks, mix, shingles, text_bytes
from gridbfs.sources.scratch import first_row, materialize, release, temporaries

COORDINATES = 256
POSTED = 32
LEADERS = (1, 8)  # in each list, by round
MISS = 1e-6
PIVOT_WIDTH = 1 << 16  # shingles of a pivot that may be broadcast, of which there are fewer than 100


@lru_cache
def sure_matches(n: int, percent: int, miss: float = MISS) -> int:
    """Largest t such that n coordinates of two texts at the threshold agree in fewer than t with probability below ``miss``."""
    p, below, t = percent / 100, 0.0, 0
    while below + (x := comb(n, t) * p**t * (1 - p) ** (n - t)) < miss:
        below, t = below + x, t + 1
    return t


def _seeds() -> tuple[np.ndarray, np.ndarray]:
    rng = np.random.default_rng(11)
    return rng.integers(1, 1 << 63, COORDINATES, dtype=np.uint64) | np.uint64(1), rng.integers(0, 1 << 63, COORDINATES, dtype=np.uint64)


def _signer(width: int):
    schema = pa.schema([("doc_id", pa.int64()), ("n_shingles", pa.int64()), ("f1", pa.int64()), ("f2", pa.int64()), ("heads", pa.list_(pa.int32())), ("sig", pa.list_(pa.int16()))])

    def sign(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        a, b = _seeds()
        for batch in batches:
            data, offsets = text_bytes(batch.column(1))
            for first, last in chunks(offsets):
                sets, at = shingles(data, offsets[first : last + 1], width)
                sizes = np.diff(at)
                full = np.flatnonzero(sizes)
                prints = np.zeros((2, last - first), np.uint64)
                sig = np.zeros((last - first, COORDINATES), np.uint32)
                if len(full):
                    where = at[:-1][full]
                    prints[0, full] = np.add.reduceat(sets, where)
                    prints[1, full] = np.add.reduceat(mix(sets ^ np.uint64(0x5851F42D4C957F2D)), where)
                    for c in range(COORDINATES):
                        if len(full) > 1:
                            least = np.minimum.reduceat(sets * a[c] + b[c], where)
                        else:  # one document of any length, by blocks
                            least = np.minimum.reduce([(sets[f : f + CHUNK_BYTES] * a[c] + b[c]).min() for f in range(0, len(sets), CHUNK_BYTES)])
                        sig[full, c] = least >> np.uint64(32)
                own = sizes > 0

                def lists(values: np.ndarray) -> pa.ListArray:
                    ends = np.concatenate([[0], np.cumsum(np.where(own, values.shape[1], 0))]).astype(np.int32)
                    return pa.ListArray.from_arrays(pa.array(ends), pa.array(values[own].reshape(-1)))

                yield pa.RecordBatch.from_arrays(
                    [
                        batch.column(0).slice(first, last - first), pa.array(sizes.astype(np.int64)),
                        pa.array(prints[0].view(np.int64)), pa.array(prints[1].view(np.int64)),
                        lists(sig[:, :POSTED].view(np.int32)), lists((sig & 0xFFFF).astype(np.uint16).view(np.int16)),
                    ],
                    schema=schema,
                )

    return sign


def _setter(width: int):
    schema = pa.schema([("node", pa.int64()), ("f1", pa.int64()), ("shingles", pa.list_(pa.int64()))])

    def gather(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            data, offsets = text_bytes(batch.column(1))
            for first, last in chunks(offsets):
                sets, at = shingles(data, offsets[first : last + 1], width)
                lists = pa.ListArray.from_arrays(pa.array(at.astype(np.int32)), pa.array(sets.view(np.int64)))
                upto = np.concatenate([np.zeros(1, np.uint64), np.cumsum(sets, dtype=np.uint64)])
                f1 = (upto[at[1:]] - upto[at[:-1]]).view(np.int64)
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(first, last - first), pa.array(f1), lists], schema=schema)

    return gather


def components(edges: DataFrame) -> DataFrame:
    """(node, component) from undirected ``edges`` (a, b); component is the smallest node reachable.

    Alternating contractions: neighbours are tied to the smallest node around,
    first the larger ones, then the smaller ones, until every edge points at its
    component's smallest node.  The star of a large component meets in a join on
    its centre, which adaptive execution splits.
    """

    def tied(e: DataFrame, larger: bool) -> DataFrame:
        both = e.select(F.col("a").alias("u"), F.col("b").alias("v"))
        both = both.unionByName(e.select(F.col("b").alias("u"), F.col("a").alias("v"))) if larger else both
        low = both.groupBy("u").agg(F.min("v").alias("m"))
        linked = both.join(low, "u")
        m = F.least("m", "u")
        if larger:
            out = linked.filter("v > u").select(F.col("v").alias("a"), m.alias("b"))
        else:
            out = linked.select(F.col("v").alias("a"), m.alias("b")).unionByName(low.select(F.col("u").alias("a"), F.col("m").alias("b")))
        return out.filter("a > b").distinct()

    ordered = edges.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).filter("a > b").distinct()
    current, mark = materialize(ordered, "cc"), None
    while True:
        now = first_row(current.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))))
        if now == mark or not now[0]:
            out = current.select(F.col("a").alias("node"), F.col("b").alias("component"))
            out.scratch_path = current.scratch_path
            return out
        mark = now
        nxt = materialize(tied(tied(current, True), False), "cc")
        release(current)
        current = nxt


def _merged(label: DataFrame, edges: DataFrame) -> DataFrame:
    """``label`` (node, component) after further ``edges`` (a, b), by way of the components that they join."""
    ends = label.select(F.col("node").alias("n"), F.col("component").alias("c"))
    here = edges.join(ends, F.col("a") == F.col("n"), "left").select(F.coalesce("c", "a").alias("a"), "b")
    both = here.join(ends, F.col("b") == F.col("n"), "left").select("a", F.coalesce("c", "b").alias("b")).filter("a <> b")
    between = materialize(both.distinct(), "between")
    if between.isEmpty():
        return label
    moved = components(between)  # of components, each named by its smallest node, which has no row in label
    to = moved.select(F.col("node").alias("c"), F.col("component").alias("low"))
    old = label.join(to, label["component"] == to["c"], "left").select("node", F.coalesce("low", "component").alias("component"))
    return materialize(old.unionByName(moved), "labels")


def _agreeing(x: str, y: str) -> Column:
    return F.aggregate(F.zip_with(x, y, lambda p, q: (p == q).cast("int")), F.lit(0), lambda s, v: s + v)


def _sets(texts: DataFrame, nodes: DataFrame, width: int) -> DataFrame:
    """(node, f1, shingles) of the documents that ``nodes`` (doc_id) names."""
    return materialize(texts.join(nodes, "doc_id", "left_semi").mapInArrow(_setter(width), "node long, f1 long, shingles array<long>"), "sets")


def _confirmed(pairs: DataFrame, texts: DataFrame, width: int, percent: int) -> DataFrame:
    """Pairs (a, b) whose full sets reach the threshold."""
    nodes = pairs.select(F.col("a").alias("doc_id")).unionByName(pairs.select(F.col("b").alias("doc_id"))).distinct()
    sets = _sets(texts, nodes, width)
    one = sets.select(F.col("node").alias("a"), F.col("shingles").alias("sa"))
    two = sets.select(F.col("node").alias("b"), F.col("shingles").alias("sb"))
    common = F.size(F.array_intersect("sa", "sb"))
    ok = common * 100 >= (F.size("sa") + F.size("sb") - common) * percent
    out = materialize(pairs.join(one, "a").join(two, "b").filter(ok).select("a", "b"), "confirmed")
    release(sets)
    return out


def _postings(linkable: DataFrame, classes: DataFrame, key: list[str], percent: int) -> DataFrame:
    """(node, f1, n_shingles, heads, sig, keys, common): one document of each class with its rarest values that others share.

    ``common`` sums how many share its values: the higher, the more central it is in its group.
    """
    first = classes.select(F.col("node").alias("doc_id"), *key)
    nodes = linkable.join(first, ["doc_id", *key], "left_semi").dropDuplicates(["doc_id", *key])  # keys with the id: no hot ones
    nodes = materialize(nodes.select(F.col("doc_id").alias("node"), "f1", "n_shingles", "heads", "sig"), "nodes")
    t = sure_matches(POSTED, percent)
    tokens = nodes.select("node", "f1", F.posexplode("heads").alias("c", "v"))
    shared = tokens.groupBy("c", "v").agg(F.count("*").alias("n")).filter("n > 1")
    ranked = join_by_keys(tokens, materialize(shared, "shared"), ["c", "v"]).groupBy("node", "f1").agg(
        F.sort_array(F.collect_list(F.struct("n", "c", "v"))).alias("l"), F.sum("n").alias("common")
    )
    # values seen once come first in the order of rarity, and need no posting
    room = F.greatest(F.lit(0), F.size("l") - (t - 1))
    keys = F.transform(F.slice("l", F.lit(1), room), lambda x: F.struct(x["c"].alias("c"), x["v"].alias("v")))
    return materialize(ranked.filter(room > 0).select("node", "f1", "common", F.sort_array(keys).alias("keys")).join(nodes, ["node", "f1"]), "postings")


def _placed(rows: DataFrame, label: DataFrame | None) -> DataFrame:
    """``rows`` with comp, the component of node so far."""
    if label is None:
        return rows.withColumn("comp", F.col("node"))
    return rows.join(label.select("node", F.col("component").alias("comp")), "node", "left").withColumn("comp", F.coalesce("comp", "node"))


def _open_lists(members: DataFrame) -> DataFrame:
    """(k, n, lead): lists of more than one component, with their size and most central member."""
    lead = F.min_by(F.struct("node", "f1"), F.struct(-F.col("common"), F.xxhash64("node"), "node", "f1"))
    return members.groupBy("k").agg(F.count("*").alias("n"), F.min("comp").alias("x"), F.max("comp").alias("y"), lead.alias("lead")).filter("x < y").select("k", "n", "lead")


def _star_pairs(lists: DataFrame, label: DataFrame | None, leaders: int) -> DataFrame:
    """(a, b), a > b: members of a list with its leaders, where their components differ."""
    members = _placed(lists, label)
    if label is None:
        heads = members.groupBy("k").agg(F.min("node").alias("lead"), F.count("*").alias("n")).filter("n > 1").withColumn("lc", F.col("lead"))
    else:
        members = materialize(members, "members")
        members = join_by_keys(members, materialize(_open_lists(members), "open-lists"), ["k"])
        first = F.row_number().over(Window.partitionBy("k").orderBy(F.xxhash64("node"), "node", "f1"))  # limited before it is shuffled
        heads = members.select("k", "n", F.col("node").alias("lead"), F.col("comp").alias("lc"), first.alias("r")).filter(F.col("r") <= leaders).drop("r")
        heads = heads.groupBy("k").agg(F.max("n").alias("n"), F.collect_list(F.struct("lead", "lc")).alias("leads"))
        wanted = join_by_keys(members.drop("n", "lead"), materialize(heads, "heads"), ["k"])
        wanted = wanted.select("node", F.explode(F.filter("leads", lambda x: x["lc"] != F.col("comp"))).alias("x")).select("node", "x.lead")
        return wanted.select(F.greatest("node", "lead").alias("a"), F.least("node", "lead").alias("b")).distinct()
    wanted = join_by_keys(members, materialize(heads, "heads"), ["k"]).filter("lc <> comp")
    return wanted.select(F.greatest("node", "lead").alias("a"), F.least("node", "lead").alias("b")).distinct()


def _matching(percent: int) -> Column:
    """Sizes allow the threshold and collisions over all coordinates reach the match threshold; columns na, nb, sa, sb."""
    return (F.least("na", "nb") * 100 >= F.greatest("na", "nb") * percent) & (_agreeing("sa", "sb") >= sure_matches(COORDINATES, percent))


def _alike(pairs: DataFrame, posted: DataFrame, percent: int) -> DataFrame:
    one = posted.select(F.col("node").alias("a"), F.col("sig").alias("sa"), F.col("n_shingles").alias("na"))
    two = posted.select(F.col("node").alias("b"), F.col("sig").alias("sb"), F.col("n_shingles").alias("nb"))
    return pairs.join(one, "a").join(two, "b").filter(_matching(percent)).select("a", "b")


def _hopeful(members: DataFrame, heads: DataFrame, percent: int) -> DataFrame:
    """(node, f1) of members of open lists that agree with other components in enough coordinates.

    A coordinate whose value no other component has among them cannot agree, so
    a member with too many of those has no partner.
    """
    own = members.select("node", "f1", "comp").distinct().join(heads, ["node", "f1"])
    tokens = materialize(own.select("node", "f1", "comp", F.posexplode("heads").alias("c", "v")), "coordinates")
    live = tokens.groupBy("c", "v").agg(F.count("*").alias("n"), F.min("comp").alias("x"), F.max("comp").alias("y")).filter("x < y").select("c", "v", "n")
    agreeing = join_by_keys(tokens, materialize(live, "live"), ["c", "v"]).groupBy("node", "f1").agg(F.count("*").alias("live"))
    kept = materialize(agreeing.filter(F.col("live") >= sure_matches(POSTED, percent)).select("node", "f1"), "hopeful")
    release(tokens)
    return kept


def _differences(lists: DataFrame, heads: DataFrame, label: DataFrame, texts: DataFrame, width: int, percent: int) -> DataFrame:
    """(p, node, f1, comp, g, room, d) for members of long lists with more than one component.

    ``p`` names a pivot, ``d`` is the difference from it, and two members are
    linked if g + g of the other - room is at most (100 + percent) times the
    size of the intersection of their differences.
    """
    with temporaries() as keep:
        members = materialize(_placed(lists, label), "members")
        open_ = materialize(_open_lists(members).filter(F.col("n") > LEADERS[-1] + 1), "open-lists")
        members = join_by_keys(members, open_.drop("lead"), ["k"]).drop("n")
        with temporaries() as also:
            members = also(materialize(members.join(_hopeful(members, heads, percent), ["node", "f1"]), "members"))
        open_ = materialize(_open_lists(members), "open-lists")
        ties = materialize(join_by_keys(members.drop("common"), open_, ["k"]).select(F.col("lead").alias("p"), "node", "f1", "comp").distinct(), "ties")
        sets = _sets(texts, ties.select(F.col("node").alias("doc_id")).distinct(), width)
        one = sets.dropDuplicates(["node", "f1"])
        pivots = ties.groupBy("p").agg(F.count("*").alias("n"))
        pivots = materialize(pivots.join(one.select(F.struct("node", "f1").alias("p"), F.col("shingles").alias("ps")), "p"), "pivots")
        both = join_by_keys(ties.join(one, ["node", "f1"]), pivots, ["p"], hot_share=100, small=F.size("ps") <= PIVOT_WIDTH)
        lost = F.array_except("ps", "shingles")
        weight = F.size("shingles") * F.lit(percent).cast("long") + F.size(lost) * F.lit(100 + percent).cast("long")
        rows = both.select(
            "p", "node", "f1", "comp", weight.alias("g"), (F.size("ps") * F.lit(100 + percent).cast("long")).alias("room"),
            F.concat(lost, F.array_except("shingles", "ps")).alias("d"),
        )
        return keep(materialize(rows, "differences"))


def _sure_edges(apart: DataFrame) -> DataFrame:
    """(a, b): each member that is linked to another whatever their differences share, with the member of the smallest loss."""
    best = apart.groupBy("p").agg(F.count("*").alias("n"), F.min(F.struct("g", "node")).alias("m"))
    hung = join_by_keys(apart.drop("d"), materialize(best, "best"), ["p"]).filter("g + m.g <= room and node <> m.node")
    return hung.select(F.greatest("node", "m.node").alias("a"), F.least("node", "m.node").alias("b")).distinct()


def _shared_edges(apart: DataFrame, label: DataFrame, percent: int) -> DataFrame:
    """(a, b): links between components that need common elements in the differences."""
    apart = materialize(_placed(apart.drop("comp"), label), "apart")
    by_comp = apart.groupBy("p", "comp").agg(F.min("g").alias("g"), F.count("*").alias("n"))
    first = by_comp.groupBy("p").agg(F.min(F.struct("g", "comp")).alias("m"), F.sum("n").alias("n"), F.count("*").alias("comps")).filter("comps > 1")
    first = materialize(first.drop("comps"), "nearest")
    second = join_by_keys(by_comp.drop("n"), first, ["p"]).filter("comp <> m.comp").groupBy("p").agg(F.min("g").alias("other"))
    near = materialize(first.join(second, "p"), "nearest")
    per = 100 + percent
    need = F.ceil((F.col("g") + F.when(F.col("comp") == F.col("m.comp"), F.col("other")).otherwise(F.col("m.g")) - F.col("room")) / per)
    rows = join_by_keys(apart, near, ["p"]).withColumn("need", F.greatest(need, F.lit(1))).filter(F.size("d") >= F.col("need")).drop("m", "other", "n")
    rows = materialize(rows, "needy")
    elements = rows.select("p", "node", "f1", "comp", F.explode("d").alias("e"))
    live = elements.groupBy("p", "e").agg(F.count("*").alias("n"), F.min("comp").alias("x"), F.max("comp").alias("y")).filter("x < y").select("p", "e", "n")
    kept = join_by_keys(elements.drop("comp"), materialize(live, "live"), ["p", "e"]).groupBy("p", "node", "f1").agg(F.sort_array(F.collect_list(F.struct("n", "e"))).alias("l"))
    # elements that no other component has come first in the order, and need no posting
    posts = F.greatest(F.size("l") - F.col("need").cast("int") + 1, F.lit(0))
    posted = kept.join(rows.drop("d"), ["p", "node", "f1"]).filter(posts > 0)
    posted = materialize(posted.select("p", "room", "node", "f1", "comp", "g", F.transform("l", lambda x: x["e"]).alias("d"), posts.alias("posts")), "posted-differences")

    def side(x: str) -> DataFrame:
        place = F.posexplode(F.slice("d", F.lit(1), F.col("posts"))).alias(f"at{x}", "e")
        return posted.select("p", "room", *[F.col(c).alias(f"{c}{x}") for c in ("node", "f1", "comp", "g")], F.size("d").alias(f"size{x}"), place)

    # at the first common element, what follows it in both differences bounds the intersection
    want = F.col("ga") + F.col("gb") - F.col("room")
    most = F.least(F.col("sizea") - F.col("ata"), F.col("sizeb") - F.col("atb")) * per
    pairs = side("a").join(side("b").drop("room"), ["p", "e"]).filter((F.col("nodea") > F.col("nodeb")) & (F.col("compa") != F.col("compb")) & (want <= most))
    pairs = materialize(pairs.select("p", "nodea", "f1a", "nodeb", "f1b", want.alias("want")).distinct(), "difference-pairs")

    def found(x: str) -> DataFrame:
        return posted.select("p", F.col("node").alias(f"node{x}"), F.col("f1").alias(f"f1{x}"), F.col("d").alias(f"d{x}"))

    both = pairs.join(found("a"), ["p", "nodea", "f1a"]).join(found("b"), ["p", "nodeb", "f1b"])
    links = both.filter(F.col("want") <= F.size(F.array_intersect("da", "db")) * per)
    return links.select(F.col("nodea").alias("a"), F.col("nodeb").alias("b")).distinct()


def near_duplicates(docs: DataFrame, width: int = 5, percent: int = 80, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, n_shingles, component_id, kept) for every row.

    Two texts are linked if 100 * intersection >= percent * union of their sets
    of distinct ``width``-word shingles.
    """
    texts = doc_text(docs, id_col, text_col)
    key = ["n_shingles", "f1", "f2"]
    with temporaries() as keep:
        signed = materialize(texts.mapInArrow(_signer(width), "doc_id long, n_shingles long, f1 long, f2 long, heads array<int>, sig array<short>"), "signatures")
        slim = keep(materialize(signed.drop("sig", "heads"), "documents"))
        linkable = signed.filter("n_shingles > 0 and doc_id is not null")
        classes = materialize(linkable.groupBy(*key).agg(F.min("doc_id").alias("node"), F.count("*").alias("n")), "classes")
        with temporaries() as also:
            posted = also(_postings(linkable, classes, key, percent))
        release(signed)
        lists = posted.select("node", "f1", "common", F.explode("keys").alias("k"))

        label, tried = None, None
        for leaders in LEADERS:
            with temporaries() as also:
                pairs = _star_pairs(lists, label, leaders)
                found = also(materialize(_alike(pairs if tried is None else pairs.join(tried, ["a", "b"], "left_anti"), posted, percent), "star-pairs"))
                more = _confirmed(found, texts, width, percent)
                label = also(components(more) if label is None else _merged(label, more))
            tried = found if tried is None else tried.unionByName(found)
        apart = _differences(lists, posted.select("node", "f1", "heads"), label, texts, width, percent)
        release(posted)
        if not apart.isEmpty():
            with temporaries() as also:
                label = also(_merged(label, _sure_edges(apart)))
            with temporaries() as also:
                label = also(_merged(label, _shared_edges(apart, label, percent)))
        final = classes.join(label.select("node", "component"), "node", "left").select(*key, "n", F.coalesce("component", "node").alias("component_id"))
        final = keep(materialize(final, "class-components"))
    none = F.lit(None).cast("long")
    alone = slim.filter("n_shingles = 0 or doc_id is null").select("doc_id", "n_shingles", F.when(F.col("n_shingles") == 0, F.col("doc_id")).otherwise(none).alias("component_id"))
    out = join_by_keys(slim.filter("n_shingles > 0 and doc_id is not null"), final, key).select("doc_id", "n_shingles", "component_id").unionByName(alone)
    return out.withColumn("kept", F.col("doc_id").eqNullSafe(F.col("component_id")))
