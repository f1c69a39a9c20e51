"""Near-duplicate classes by ProbMinHash over weighted word shingles.

Shingles are five words, weighted by 1 + ln(how often a text has them), so that a phrase said a hundred times weighs more
than one said once but does not outweigh a page; the measure is the probability Jaccard similarity of the
weights, J(x, y) = sum over shared d of 1 / sum over e of max(x_e / x_d, y_e / y_d), which for equal weights is the plain
Jaccard similarity. Every shingle is a Poisson process of arrivals, at a rate of its weight, on the components of a
signature; a component keeps the shingle that arrives first, and a shingle stops when its next arrival is later than
every component's present first. Two texts agree in a component with probability J.

Signatures are banded. The members of a band's bucket are compared by signature, and the bucket gives a spanning forest of
its likely pairs, so that no group's pairs are all emitted; a bucket too large for one task is joined as it stands.
Forests join into families; a family's texts are then compared exactly, large families block against block until every
pair that is not in one class has been met, and the links found exactly join into classes.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from grove.llm.common import connected_components, materialize

WIDTH = 5
SIMILARITY = 0.8
BANDS, ROWS = 40, 6
COMPONENTS = BANDS * ROWS
#: Pairs that agree in this share of the components are likely (four standard errors under the similarity).
LIKELY = 0.69
#: Distinct texts that are compared with one another in one block, at most.
BLOCK = 1000
#: In groups of more blocks than one, the members that share most buckets are compared with every block.
HUBS = 16
#: What rounding may take from a bound.
SLACK = 1e-4

_M1, _M2, _STEP = np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB), np.uint64(0x9E3779B97F4A7C15)
_MULTIPLY = np.uint64(0x100000001B3)


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective scrambling of 64-bit integers."""
    x = (x ^ (x >> np.uint64(30))) * _M1
    x = (x ^ (x >> np.uint64(27))) * _M2
    return x ^ (x >> np.uint64(31))


def shingles(text: str | None, width: int = WIDTH) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct shingle hashes of the whole text and their weights; a text of 1 to ``width`` words has one shingle."""
    words = text.encode("utf-8", "surrogatepass").split() if isinstance(text, str) else []
    if not words:
        return np.zeros(0, np.uint64), np.zeros(0)
    h = np.fromiter(map(xxhash.xxh64_intdigest, words), np.uint64, len(words))
    n = max(1, len(h) - width + 1)
    out = np.full(n, min(len(h), width), np.uint64)
    for i in range(min(len(h), width)):
        out = mix(out * _MULTIPLY + h[i : i + n])
    h, count = np.unique(out, return_counts=True)
    return h, 1 + np.log(count)


def signatures(sets: list[tuple[np.ndarray, np.ndarray]], m: int = COMPONENTS) -> np.ndarray:
    """ProbMinHash signatures of several weighted sets at once: rounds of arrivals over all elements still alive."""
    n = len(sets)
    first = np.full(n * m, np.inf)
    winner = np.zeros(n * m, np.uint64)
    row = np.repeat(np.arange(n), [len(h) for h, _ in sets])
    element = np.concatenate([h for h, _ in sets]) if n else np.zeros(0, np.uint64)
    rate = np.concatenate([w for _, w in sets]).astype(float) if n else np.zeros(0)
    clock = np.zeros(len(element))
    step = np.zeros(1, np.uint64)
    while len(element):
        step = step + _STEP
        u = mix(element + step)
        clock = clock - np.log(((u >> np.uint64(11)).astype(float) + 0.5) * 2.0**-53) / rate
        place = row * m + (mix(u) % np.uint64(m)).astype(np.int64)
        early = clock < first[place]
        np.minimum.at(first, place[early], clock[early])
        won = clock == first[place]
        winner[place[won]] = element[won]
        stay = clock < first.reshape(n, m).max(1)[row]
        element, rate, row, clock = element[stay], rate[stay], row[stay], clock[stay]
    return winner.reshape(n, m)


def similarity(x: tuple[np.ndarray, np.ndarray], y: tuple[np.ndarray, np.ndarray]) -> float:
    """Exact probability Jaccard similarity of two weighted sets, in n log n."""
    (hx, wx), (hy, wy) = x, y
    if not len(hx) or not len(hy):
        return 0.0
    _, i, j = np.intersect1d(hx, hy, assume_unique=True, return_indices=True)
    if not len(i):
        return 0.0
    if (wx == wx[0]).all() and (wy == wy[0]).all():
        return len(i) / (len(hx) + len(hy) - len(i))
    a, b = wx[i].astype(float), wy[j].astype(float)
    order = np.argsort(a / b)
    a, b = a[order], b[order]
    # for a shared d, max(x_e/x_d, y_e/y_d) is y_e/y_d where e's ratio x/y is below d's, else x_e/x_d
    only_x, only_y = wx.sum() - a.sum(), wy.sum() - b.sum()
    below = np.cumsum(b) - b
    above = a.sum() - (np.cumsum(a) - a)
    return float((1 / ((above + only_x) / a + (below + only_y) / b)).sum())


def _masses(xs: list, ys: list) -> np.ndarray:
    """``m[i, j]``: the share of the weight of ``xs[i]`` that lies on shingles of ``ys[j]``."""
    nx, ny = len(xs), len(ys)
    hx, hy = np.concatenate([h for h, _ in xs]), np.concatenate([h for h, _ in ys])
    wx = np.concatenate([w / w.sum() if len(w) else w for _, w in xs])
    ix, iy = np.repeat(np.arange(nx), [len(h) for h, _ in xs]), np.repeat(np.arange(ny), [len(h) for h, _ in ys])
    both = np.intersect1d(hx, hy)
    out = np.zeros((nx, ny))
    if not len(both):
        return out
    cx, cy = np.searchsorted(both, hx), np.searchsorted(both, hy)
    inx, iny = both[np.minimum(cx, len(both) - 1)] == hx, both[np.minimum(cy, len(both) - 1)] == hy
    cx, wx, ix, cy, iy = cx[inx], wx[inx], ix[inx], cy[iny], iy[iny]
    ox, oy = np.argsort(cx, kind="stable"), np.argsort(cy, kind="stable")
    cx, wx, ix, cy, iy = cx[ox], wx[ox], ix[ox], cy[oy], iy[oy]
    dx, dy = np.bincount(cx, minlength=len(both)), np.bincount(cy, minlength=len(both))
    # common shingles as columns of dense products, rare ones pair by pair
    dense = dx * dy > max(64, nx * ny // 200)
    place = np.cumsum(dense) - 1
    for lo in range(0, int(dense.sum()), 512):
        a = dense[cx] & (place[cx] >= lo) & (place[cx] < lo + 512)
        b = dense[cy] & (place[cy] >= lo) & (place[cy] < lo + 512)
        left, right = np.zeros((nx, 512), np.float32), np.zeros((ny, 512), np.float32)
        left[ix[a], place[cx[a]] - lo] = wx[a]
        right[iy[b], place[cy[b]] - lo] = 1
        out += left @ right.T
    start = np.cumsum(dy) - dy
    rare = np.flatnonzero(~dense[cx])
    ends = np.cumsum(dy[cx[rare]])
    flat = out.reshape(-1)
    lo = 0
    while lo < len(rare):
        hi = max(lo + 1, int(np.searchsorted(ends, (ends[lo - 1] if lo else 0) + 2_000_000, "right")))
        part = rare[lo:hi]
        times = dy[cx[part]]
        at = np.arange(times.sum()) - np.repeat(np.cumsum(times) - times, times) + np.repeat(start[cx[part]], times)
        flat += np.bincount(np.repeat(ix[part], times) * ny + iy[at], np.repeat(wx[part], times), nx * ny)
        lo = hi
    return out


def _bounds(xs: list, ys: list | None = None) -> np.ndarray:
    """Upper bounds of the similarities of ``xs`` with ``ys``, or with one another; exact where weights are equal.

    With shares p and q of the two weights on shared shingles, J is at most 1 / (1 / p + 1 / q - 1): each shared d gives
    at most 1 / (1 / p_d + (1 - q) / q_d), a concave form that grows when it is added up.
    """
    p = _masses(xs, xs if ys is None else ys)
    q = p.T if ys is None else _masses(ys, xs).T
    with np.errstate(divide="ignore"):
        return np.where((p > 0) & (q > 0), 1 / (1 / p + 1 / q - 1), 0).astype(np.float32)


def _forest(agree: np.ndarray, least: float, root: np.ndarray | None = None, exact=None) -> list[tuple[int, int]]:
    """Edges of a spanning forest of the pairs with ``agree`` of ``least``, most alike first; ``exact`` may refuse a pair."""
    k = len(agree)
    groups = k if root is None else len(np.unique(root))
    root = np.arange(k) if root is None else root

    def find(i: int) -> int:
        while root[i] != i:
            root[i] = root[root[i]]
            i = root[i]
        return i

    i, j = np.nonzero(np.triu(agree >= least, 1))
    edges = []
    order = np.argsort(-agree[i, j], kind="stable")
    i, j = i[order], j[order]
    lo = 0
    while lo < len(i) and groups > 1:
        part = slice(lo, lo + 4096)
        tops = np.array([find(x) for x in range(k)]) if lo else np.arange(k)
        open_ = np.flatnonzero(tops[i[part]] != tops[j[part]]) + lo
        for e in open_:
            a, b = find(i[e]), find(j[e])
            if a != b and (exact is None or exact(int(i[e]), int(j[e]))):
                root[a] = b
                groups -= 1
                edges.append((int(i[e]), int(j[e])))
        lo += 4096
    return edges


def _runs(batches: Iterator[pd.DataFrame], key: list[str]) -> Iterator[pd.DataFrame]:
    """Whole runs of equal keys of a sorted partition; several short runs may come in one frame."""
    rest = None
    for batch in batches:
        if rest is not None:
            batch = pd.concat([rest, batch], ignore_index=True)
        last = (batch[key] == batch[key].iloc[-1]).all(axis=1).to_numpy()
        cut = len(last) - int(np.argmin(last[::-1])) if not last.all() else 0
        rest = batch.iloc[cut:]
        if cut:
            yield batch.iloc[:cut]
    if rest is not None and len(rest):
        yield rest


def _slices(frame: pd.DataFrame, key: list[str]) -> list[tuple[int, int]]:
    new = (frame[key].to_numpy()[1:] != frame[key].to_numpy()[:-1]).any(axis=1)
    cuts = [0, *(np.flatnonzero(new) + 1).tolist(), len(frame)]
    return list(zip(cuts[:-1], cuts[1:], strict=True))


def _sign(docs: DataFrame) -> DataFrame:
    """``(id, key, bands, sig)`` of every ``(id, text)`` with words: text digest, band hashes, one byte a component."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            for lo in range(0, len(batch), 250):
                part = batch.iloc[lo : lo + 250]
                sets = [shingles(t) for t in part["text"]]
                sig = signatures(sets)
                band = np.zeros((len(part), BANDS), np.uint64)
                for r in range(ROWS):
                    band = mix(band * _MULTIPLY + sig[:, r::ROWS])
                band = mix(band + np.arange(BANDS, dtype=np.uint64)).view(np.int64)
                bands = [b if len(h) else b[:0] for b, (h, _) in zip(band, sets, strict=True)]
                small = (mix(sig) & np.uint64(255)).astype(np.uint8)
                yield pd.DataFrame({"id": part["id"], "key": part["key"], "bands": bands, "sig": [s.tobytes() for s in small]})

    return docs.mapInPandas(run, "id long, key binary, bands array<long>, sig binary")


def _likely_pairs(members: DataFrame) -> DataFrame:
    """``(a, b)`` from ``(bucket, id, sig)``: spanning forests of the likely pairs of each bucket."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for frame in _runs(batches, ["bucket"]):
            ids = frame["id"].to_numpy()
            sig = np.frombuffer(b"".join(frame["sig"]), np.uint8).reshape(len(frame), COMPONENTS)
            cuts = _slices(frame, ["bucket"])
            two = np.array([a for a, b in cuts if b - a == 2], int)
            out = []
            if len(two):
                close = (sig[two] == sig[two + 1]).mean(1) >= LIKELY
                out.append(np.stack([ids[two[close]], ids[two[close] + 1]], 1))
            for a, b in cuts:
                if b - a > 2:
                    own = sig[a:b]
                    agree = np.zeros((b - a, b - a), np.float32)
                    for c in range(b - a):
                        agree[c, c + 1 :] = (own[c + 1 :] == own[c]).mean(1)
                    if edges := _forest(agree, LIKELY):
                        e = np.array(edges)
                        out.append(np.stack([ids[a + e[:, 0]], ids[a + e[:, 1]]], 1))
            pairs = np.concatenate(out) if out else np.zeros((0, 2), np.int64)
            yield pd.DataFrame({"a": pairs.min(1) if len(pairs) else [], "b": pairs.max(1) if len(pairs) else []}, dtype="int64")

    return members.mapInPandas(run, "a long, b long")


def _exact_links(texts: DataFrame) -> DataFrame:
    """``(a, b)`` from ``(family, block, id, text)``: links that span the classes of each block, by exact similarity.

    Every pair whose bound allows it is tried, so a refused pair never hides another. Signature estimates only make
    families; they decide no link.
    """

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for frame in _runs(batches, ["family", "block"]):
            ids, out = frame["id"].to_numpy(), []
            for a, b in _slices(frame, ["family", "block"]):
                if b - a < 2:
                    continue
                sets = [shingles(t) for t in frame["text"].iloc[a:b]]
                test = lambda i, j, sets=sets: similarity(sets[i], sets[j]) >= SIMILARITY
                bound = np.triu(_bounds(sets) if b - a > 12 else np.ones((b - a, b - a), np.float32), 1)
                out += [(ids[a + i], ids[a + j]) for i, j in _forest(bound, SIMILARITY - SLACK, exact=test)]
            yield pd.DataFrame(out, columns=["a", "b"], dtype="int64")

    return texts.mapInPandas(run, "a long, b long")


def _links_between(texts: DataFrame) -> DataFrame:
    """``(a, b)`` from ``(family, task, side, id, root, text)``: links that join different roots across a task's two sides.

    A task with one side only compares that side with itself. Every pair whose bound allows it is tried exactly, unless
    its ends are joined by then.
    """

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for frame in _runs(batches, ["family", "task"]):
            ids, out = frame["id"].to_numpy(), []
            for a, b in _slices(frame, ["family", "task"]):
                sets = [shingles(t) for t in frame["text"].iloc[a:b]]
                cut = int((frame["side"].iloc[a:b] == 0).sum())
                bound = np.zeros((b - a, b - a), np.float32)
                if 0 < cut < b - a:
                    bound[:cut, cut:] = _bounds(sets[:cut], sets[cut:])
                else:
                    bound[:] = _bounds(sets)
                _, first, own = np.unique(frame["root"].iloc[a:b], return_index=True, return_inverse=True)
                root = first[own]
                bound[root[:, None] == root[None, :]] = 0
                test = lambda i, j, sets=sets: similarity(sets[i], sets[j]) >= SIMILARITY
                out += [(ids[a + i], ids[a + j]) for i, j in _forest(bound, SIMILARITY - SLACK, root, test)]
            yield pd.DataFrame(out, columns=["a", "b"], dtype="int64")

    return texts.mapInPandas(run, "a long, b long")


def _rest_tasks(families: DataFrame, links: DataFrame, size: int) -> DataFrame | None:
    """``(family, task, side, id, root)``: what is still to be compared in families of more than ``size`` members.

    ``root`` is the class by the ``links`` found so far. The members outside a family's largest class are dealt into
    blocks of half of ``size``, as are those inside; every block of the former is a task with itself, with every other of
    them and with every block of the latter. So each pair that is not yet in one class meets in some task.
    """
    large = families.groupBy("family").agg(F.count(F.lit(1)).alias("n")).filter(F.col("n") > size).select("family")
    large = materialize(families.join(large, "family").select("family", "id"), "large")
    if large.isEmpty():
        return None
    half = max(1, size // 2)
    found = connected_components(links)
    at = large.join(found, "id", "left").select("family", "id", F.coalesce("root", "id").alias("root"))
    sizes = at.groupBy("family", "root").agg(F.count(F.lit(1)).alias("n"))
    main = sizes.groupBy("family").agg(F.max_by("root", F.struct("n", "root")).alias("main"), F.max("n").alias("inside"), F.sum("n").alias("n"))
    blocks = lambda n: F.ceil(n / half).cast("long")
    main = main.filter("inside < n").select("family", "main", blocks(F.col("n") - F.col("inside")).alias("rests"), blocks(F.col("inside")).alias("mains"))
    at = at.join(main, "family")
    deal = lambda n: F.pmod(F.xxhash64("id", "family", F.lit("rest")), F.col(n))
    own, other, lo, hi = (F.col(c) for c in ("own", "other", "lo", "hi"))
    outside = at.filter("root <> main").withColumn("own", deal("rests"))
    outside = outside.withColumn("other", F.explode(F.sequence(F.lit(0).cast("long"), F.col("rests") + F.col("mains") - 1)))
    outside = outside.withColumn("lo", F.least(own, other)).withColumn("hi", F.greatest(own, other)).withColumn("side", (lo < own).cast("int"))
    inside = at.filter("root = main").withColumn("own", deal("mains") + F.col("rests")).withColumn("lo", F.explode(F.sequence(F.lit(0).cast("long"), F.col("rests") - 1)))
    inside = inside.withColumn("hi", own).withColumn("side", F.lit(1))
    shape = ["family", (lo * (F.col("rests") + F.col("mains")) + hi).alias("task"), "side", "id", "root"]
    return materialize(outside.select(*shape).union(inside.select(*shape)), "rest")


def _blocked(rows: DataFrame, key: str, popular: DataFrame, size: int, hubs: int) -> DataFrame:
    """``(key, id, block)``: groups of at most ``size`` rows are block 0; larger ones are dealt by a hash into such blocks.

    A large group's ``hubs`` most popular members stand in all its blocks, so that a member whose only links lead to the
    centre of its group meets the centre. The most popular are found block by block and then among those found, so no
    task holds a group.
    """
    totals = rows.groupBy(key).agg(F.count(F.lit(1)).alias("n")).filter(F.col("n") > size).select(key, F.ceil(F.col("n") / size).cast("int").alias("blocks"))
    totals = materialize(totals, "large")
    dealt = rows.join(totals, key, "left").withColumn("block", F.coalesce(F.pmod(F.xxhash64("id", key), F.col("blocks")), F.lit(0)).cast("int"))
    own = dealt.select(key, "id", "block")
    if totals.isEmpty():
        return own
    large = dealt.filter("blocks IS NOT NULL").join(popular, "id").select(key, "id", "block", "blocks", "pop")
    order = [F.desc("pop"), F.col("id")]
    first = large.withColumn("place", F.row_number().over(Window.partitionBy(key, "block").orderBy(*order))).filter(F.col("place") <= hubs)
    first = first.withColumn("place", F.row_number().over(Window.partitionBy(key).orderBy(*order))).filter(F.col("place") <= hubs)
    spread = first.select(key, "id", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)).alias("block"))
    return own.union(spread).distinct()


def near_classes(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", block: int = BLOCK, hubs: int = HUBS) -> DataFrame:
    """``(id, class_id)`` with one row for each row of ``docs``; ``class_id`` is the smallest id of the row's class.

    Classes are the components of the links of similarity 0.8 or more between texts, and of equal texts. Texts without
    words are alike only if equal; rows with a null text are alone, as are rows with a null id (their class is null).
    Rows that repeat an id are in one class by that id. An empty table gives an empty result; further columns are not
    read.

    Equal texts are joined first, by digest and grouped minimum, so copies cost one signature each and nothing more.
    What is compared in one task is bounded by ``block``. A bucket of more texts is taken into one family whole. A larger
    family is first compared in blocks, where its most popular members meet every block; then every block of members
    outside its largest class is compared with every block, so no pair of a family is left out.
    """
    spark = docs.sparkSession
    n = int(spark.conf.get("spark.sql.shuffle.partitions"))
    base = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text"))
    base = base.filter("id IS NOT NULL AND text IS NOT NULL").withColumn("key", F.unhex(F.md5(F.col("text").cast("binary"))))
    signed = materialize(_sign(base.select("id", "key", "text")), "signatures")
    copies = materialize(signed.groupBy("key").agg(F.min("id").alias("rep")), "copies")

    worded = signed.filter(F.size("bands") > 0).join(copies, (signed["key"] == copies["key"]) & (signed["id"] == copies["rep"]), "left_semi")
    buckets = worded.select("id", F.explode("bands").alias("bucket")).distinct()
    # counted by partial sums and joined back: a bucket with any share of the rows is split by the join, not put in one task
    sizes = buckets.groupBy("bucket").agg(F.count(F.lit(1)).alias("n")).filter("n > 1")
    shared = buckets.join(sizes, "bucket").select("id", "bucket", "n")
    shared = materialize(shared, "buckets")
    popular = materialize(shared.groupBy("id").agg(F.sum("n").alias("pop")), "popular")
    members = shared.filter(F.col("n") <= block).select("bucket", "id")
    wide = shared.filter(F.col("n") > block)
    wide = wide.join(wide.groupBy("bucket").agg(F.min("id").alias("a")), "bucket").select("a", F.col("id").alias("b")).filter("a < b")
    wanted = worded.join(popular.select("id"), "id", "left_semi").groupBy("id").agg(F.first("sig").alias("sig"))
    members = members.join(wanted, "id").select("bucket", "id", "sig")
    members = members.repartition(n, "bucket").sortWithinPartitions("bucket", "id")
    likely = materialize(_likely_pairs(members).union(wide).distinct(), "likely")

    families = materialize(connected_components(likely).withColumnRenamed("root", "family"), "families")
    blocked = materialize(_blocked(families, "family", popular, block, hubs), "blocks")
    kept = base.join(families.select("id"), "id", "left_semi").dropDuplicates(["id", "key"])
    kept = materialize(kept, "texts")
    texts = kept.join(blocked, "id").select("family", "block", "id", "text").repartition(n, "family", "block").sortWithinPartitions("family", "block", "id")
    links = materialize(_exact_links(texts), "exact")
    rest = _rest_tasks(families, links, block)
    if rest is not None:
        rest = rest.join(kept.select("id", "text"), "id").select("family", "task", "side", "id", "root", "text")
        rest = rest.repartition(n, "family", "task").sortWithinPartitions("family", "task", "side", "id")
        links = links.union(materialize(_links_between(rest), "between"))

    named = signed.select("id", "key").join(copies, "key")
    repeated = signed.groupBy("id").agg(F.count_distinct("key").alias("k")).filter("k > 1").select("id")
    joined = named.join(repeated, "id", "left_semi").select(F.col("rep").alias("a"), F.col("id").alias("b"))
    classes = connected_components(links.union(joined))
    out = named.join(classes.select(F.col("id").alias("rep"), "root"), "rep", "left").select(F.col("id").alias(id_col), F.coalesce("root", "rep").alias("class_id"))
    alone = docs.filter(F.col(id_col).isNull() | F.col(text_col).isNull()).select(F.col(id_col).cast("long").alias(id_col), F.col(id_col).cast("long").alias("class_id"))
    return out.union(alone)


def keep_one(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", **options) -> DataFrame:
    """One row of each class, with its columns: that whose id is the class id; rows with a null id or text stay.

    Of rows that repeat an id, one with the smallest digest of its text stays.
    """
    classes = materialize(near_classes(docs, id_col, text_col, **options), "classes")
    gone = materialize(classes.filter(F.col(id_col) != F.col("class_id")).select(F.col(id_col).alias("_gone")).distinct(), "gone")
    out = docs.join(gone, docs[id_col] == gone["_gone"], "left_anti")
    repeated = materialize(classes.filter(F.col(id_col).isNotNull()).groupBy(F.col(id_col).alias("_id")).agg(F.count(F.lit(1)).alias("_n")).filter("_n > 1"), "repeated")
    if repeated.isEmpty():
        return out
    again = F.col(id_col).isNotNull() & F.col(text_col).isNotNull()
    twice = out.join(repeated, (out[id_col] == repeated["_id"]) & again, "left_semi")
    order = Window.partitionBy(id_col).orderBy(F.md5(F.col(text_col).cast("binary")))
    one = twice.withColumn("_place", F.row_number().over(order)).filter("_place = 1").drop("_place")
    rest = out.join(repeated, (out[id_col] == repeated["_id"]) & again, "left_anti")
    return rest.select(*docs.columns).unionByName(one.select(*docs.columns))


def op2_near_dedup(spark, sf_dir: str) -> DataFrame:
    return near_classes(spark.read.parquet(f"{sf_dir}/documents.parquet"))
