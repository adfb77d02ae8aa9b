"""Near-duplicate documents by BagMinHash signatures, banding and exact verification.

A document is the multiset of its five-word shingles. A shingle of weight w owns
the unit steps of (0, w]; dyadic intervals of these steps each carry a Poisson
process whose points have an arrival time, a signature component and a step, and
count if the step is within the weight. A component keeps its earliest point, so
two documents agree in a component with the probability of their weighted Jaccard
similarity. Bands of components are buckets. Documents of the same words are one
node, known by the digest of these words.

Links are found without listing the pairs of a bucket. First every member is
compared with the leaders of its buckets (a few orders, so a document meets
several), and what is linked becomes components. Where a bucket still holds
several components, its members are compared with its hubs, the members of most
links. What is still apart are strays outside a bucket's main component;
only these are compared with the members of other components, and a pair leaves
the join once, in the first bucket that it shares, and only if sizes and parity
bits allow a link. Parity bits tell which bins hold an odd number of shingles, so
bits that differ never outnumber shingles that differ: the filter drops no link.
Pairs are verified exactly on their multisets; every component is a class.

Keys that many rows share (a digest, bucket, class or leader) are not gathered in
one task: their rows stay where they are and meet the key's one row by broadcast,
of which there are at most ``HOT_KEYS``, or are dealt with copies of the leader's text.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import alone, removed, scratch, sieve, sliced, written
from .shingles import mixed, overlap, shingle_hashes, word_hashes

THRESHOLD = 0.8
ROWS, BANDS = 5, 32  # a pair at 0.8 is missed with probability 3e-6
COMPONENTS = ROWS * BANDS
HELD = 8_000_000  # characters of texts whose shingles a verifying task keeps; then it starts anew
ORDERS = 4  # orders in which buckets choose their leaders
HUBS = 8  # hubs a bucket names
PARITY_WORDS = 16  # 64-bit words of parity bits
LINKS = 500_000  # links whose components one task finds; more take rounds over all tasks
HOT_KEYS, FEW_ROWS = 1000, 256  # a key is hot with over a 1000th of the rows, and with over 256
_K, _T = np.uint64(0xD1B54A32D192ED03), np.uint64(0x8CB92BA72F3D8DD7)


def signature(shingles: np.ndarray, m: int = COMPONENTS) -> np.ndarray:
    """Component j: the identity of the earliest of all counted points that fell to j. Empty for no shingles.

    Points of rate ``len(shingles)`` reach all components by ``horizon`` nineteen
    times in twenty; where they do not, it is moved out.
    """
    if not len(shingles):
        return np.empty(0, dtype=np.uint64)
    items, weight = np.unique(shingles, return_counts=True)
    horizon = m * (np.log(m) + 3) / len(shingles)
    if len(items) < len(shingles):
        level = np.ceil(np.log2(weight)).astype(np.int64)  # intervals (0, 1], (1, 2], (2, 4], ... up to the one that holds w
        ends = np.cumsum(level + 1)
        at = np.repeat(np.arange(len(items)), level + 1)
        k = np.arange(ends[-1]) - (ends - level - 1)[at]
        low = np.where(k == 0, 0, 2.0 ** (k - 1))
        rate = np.where(k == 0, 1.0, low)
        seeds, weight = mixed(items[at] + k.astype(np.uint64) * _K), weight[at]
    else:
        low, rate = np.zeros(len(items)), np.ones(len(items))
        seeds = mixed(items)
    while True:
        best, who = _earliest(seeds, low, rate, weight, horizon, m)
        if best.max() <= horizon:
            return who
        horizon *= 2


def _earliest(seeds: np.ndarray, low: np.ndarray, rate: np.ndarray, weight: np.ndarray, horizon: float, m: int) -> tuple[np.ndarray, np.ndarray]:
    """Arrival time and identity of the earliest counted point of each component among those that arrive by ``horizon``."""
    best, who = np.full(m, np.inf), np.zeros(m, dtype=np.uint64)
    time, count, limit = np.zeros(len(seeds)), 0, horizon
    mean = horizon * rate.mean()
    turns = int(mean + np.sqrt(mean)) + 1
    while len(seeds):
        turn = (np.arange(count, count + turns, dtype=np.uint64) + np.uint64(1)) * _T
        points = mixed(seeds[:, None] + turn)
        arrive = time[:, None] + np.cumsum(-np.log1p((points >> np.uint64(11)) * -(2.0**-53)), axis=1) / rate[:, None]
        near = np.flatnonzero(arrive <= limit)
        of, x, ident = near // turns, arrive.ravel()[near], points.ravel()[near]
        more = mixed(ident + _K)
        counted = low[of] + rate[of] * ((more >> np.uint64(32)) * 2.0**-32) < weight[of]
        x, ident, more = x[counted], ident[counted], more[counted]
        j = (((more & np.uint64(0xFFFFFFFF)) * np.uint64(m)) >> np.uint64(32)).astype(np.int64)
        order = np.argsort(-x)  # the earliest is written last
        x, ident, j = x[order], ident[order], j[order]
        fresh_x, fresh = np.full(m, np.inf), np.zeros(m, dtype=np.uint64)
        fresh_x[j], fresh[j] = x, ident
        better = fresh_x < best
        best[better], who[better] = fresh_x[better], fresh[better]
        limit = min(horizon, best.max())
        time, count, turns = arrive[:, -1], count + turns, min(turns, 64)
        live = np.flatnonzero(time < limit)
        seeds, low, rate, weight, time = seeds[live], low[live], rate[live], weight[live], time[live]
    return best, who


def band_keys(who: np.ndarray, rows: int = ROWS) -> np.ndarray:
    """A key per band of each signature, one signature a row."""
    parts = who.reshape(*who.shape[:-1], -1, rows)
    key = np.arange(1, parts.shape[-2] + 1, dtype=np.uint64) * _K
    for i in range(rows):
        key = mixed(key + parts[..., i])
    return key.view(np.int64)


def parity_bits(shingles: np.ndarray, words: int = PARITY_WORDS) -> np.ndarray:
    """Bit i: whether an odd number of shingles fell to bin i."""
    odd = np.bincount((shingles >> np.uint64(20)).astype(np.int64) % (64 * words), minlength=64 * words) & 1
    return np.packbits(odd.astype(bool)).view(np.int64)


def digest(words: np.ndarray) -> bytes | None:
    return xxhash.xxh128_digest(words.tobytes()) if len(words) else None


def sketches(docs: DataFrame) -> DataFrame:
    """doc_id, digest of the words (null without a word), band keys, number of shingles, parity bits."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        alone("shingles")
        for batch in sliced(batches):
            names: list[bytes | None] = []
            sizes, bits, whos = [], [], []
            for text in batch.column("text").to_pylist():
                words = word_hashes(text)
                shingles = shingle_hashes(words)
                names.append(digest(words))
                sizes.append(len(shingles))
                bits.append(parity_bits(shingles).tolist() if len(words) else None)
                if len(words):
                    whos.append(signature(shingles))
            keys = iter(band_keys(np.array(whos, dtype=np.uint64).reshape(-1, COMPONENTS)).tolist())
            bands = [next(keys) if x else None for x in names]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(names, pa.binary()), pa.array(bands, pa.list_(pa.int64())), pa.array(sizes, pa.int64()), pa.array(bits, pa.list_(pa.int64()))], names=["doc_id", "digest", "bands", "size", "bits"])

    return docs.mapInArrow(run, "doc_id long, digest binary, bands array<long>, size long, bits array<long>")


def _hot(rows: int) -> int:
    """Rows beyond which a key is hot: no more than ``HOT_KEYS`` keys can be."""
    return max(FEW_ROWS, rows // HOT_KEYS)


def _joined(big: DataFrame, small: DataFrame, keys: list[str], rows: int) -> DataFrame:
    """``big``, of ``rows`` rows, with the one row of ``small`` for its keys; ``small`` counts in ``n`` the rows of ``big`` that have them."""
    limit = _hot(rows)
    if limit >= rows:  # no key can be hot
        return big.join(small.drop("n"), keys)
    hot, cold = small.filter(F.col("n") > limit).drop("n"), small.filter(F.col("n") <= limit).drop("n")
    rest = big.join(F.broadcast(hot.select(*keys)), keys, "left_anti")
    return big.join(F.broadcast(hot), keys).unionByName(rest.join(cold, keys))


def _verified(pairs: DataFrame, docs: DataFrame, threshold: float, path: str) -> DataFrame:
    """The links among ``pairs`` (a, b, doc_a, doc_b): those whose exact similarity reaches the threshold, as a table (a, b).

    Many pairs may share b: its text is dealt in as many copies as its pairs need.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        alone("shingles")
        kept: dict[bytes, np.ndarray | None] = {}
        room = HELD

        def hashed(node: bytes, text: str) -> np.ndarray | None:
            """None where the text is another one of a repeated doc_id."""
            nonlocal room
            if kept.get(node) is None:
                if room < 0:
                    kept.clear()
                    room = HELD
                words = word_hashes(text)
                if digest(words) != node:
                    return None
                kept[node] = shingle_hashes(words)
                room -= len(text)
            return kept[node]

        for batch in sliced(batches):
            out = []
            for a, b, ta, tb in zip(*(batch.column(c).to_pylist() for c in ("a", "b", "text_a", "text_b"))):
                x, y = hashed(a, ta), hashed(b, tb)
                if x is not None and y is not None and overlap(x, y) >= threshold:
                    out.append((a, b))
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(c, pa.binary()) for c in zip(*out)], names=["a", "b"])

    spark = docs.sparkSession
    rows = pairs.count()
    if not rows:
        return written(spark.createDataFrame([], "a binary, b binary"), path)
    limit = _hot(rows)
    ids = written(pairs.select(F.col("doc_a").alias("doc_id")).union(pairs.select("doc_b")).distinct(), f"{path}-ids")
    crowd = pairs.groupBy("doc_b").agg(F.count("*").alias("n")).filter(F.col("n") > limit)
    crowd = F.broadcast(written(crowd.select("doc_b", F.ceil(F.col("n") / limit).cast("int").alias("copies")), f"{path}-crowd"))
    texts = written(docs.filter(sieve(ids)(F.col("doc_id"))), f"{path}-texts")  # the joins below drop the few others
    left = pairs.join(crowd, "doc_b", "left").withColumn("copy", F.pmod(F.xxhash64("a"), F.coalesce("copies", F.lit(1)).cast("long")).cast("int")).drop("copies")
    right = texts.select(F.col("doc_id").alias("doc_b"), F.col("text").alias("text_b")).join(crowd, "doc_b", "left")
    right = right.select("doc_b", "text_b", F.explode(F.sequence(F.lit(0), F.coalesce("copies", F.lit(1)) - 1)).alias("copy"))
    wide = left.join(texts.select(F.col("doc_id").alias("doc_a"), F.col("text").alias("text_a")), "doc_a").join(right, ["doc_b", "copy"])
    links = written(wide.select("a", "b", "text_a", "text_b").mapInArrow(run, "a binary, b binary"), path)
    for x in ("ids", "crowd", "texts"):
        removed(spark, f"{path}-{x}")
    return links


def _can(a: str | Column, b: str | Column, threshold: float) -> Column:
    """Whether multisets of so many shingles can reach the threshold: their similarity is at most the ratio of the sizes."""
    return F.least(a, b) >= F.greatest(a, b) * F.lit(threshold - 1e-9)


def _bits_can(threshold: float) -> Column:
    """Whether sizes ``na``, ``nb`` and parity bits ``ba``, ``bb`` can reach the threshold: bits that differ are at most shingles that differ."""
    apart = sum((F.bit_count(F.col("ba")[i].bitwiseXOR(F.col("bb")[i])) for i in range(PARITY_WORDS)), F.lit(0))
    return apart <= (F.col("na") + F.col("nb")) * F.lit((1 - threshold) / (1 + threshold) + 1e-9)


def components(edges: DataFrame, base: str) -> DataFrame:
    """(node, root): the least node of every connected component, for the nodes of ``edges`` (a, b).

    Up to ``LINKS`` edges are one task's. More take alternating stars: every node's
    larger neighbours, then every node's smaller ones, are tied to the least node
    around it, until nothing moves. Each round is a written table.
    """
    spark, step, before = edges.sparkSession, 0, None
    now = written(edges.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).filter("u <> v").distinct(), f"{base}-0")
    if now.count() <= LINKS:
        return written(now.coalesce(1).mapInArrow(_least, "node binary, root binary"), f"{base}-1")
    while True:
        # a node with several ties, or between others, still moves
        sides = now.select(F.col("u").alias("x"), F.lit(1).alias("up"), F.lit(0).alias("down")).union(now.select("v", F.lit(0), F.lit(1)))
        if sides.groupBy("x").agg(F.sum("up").alias("up"), F.sum("down").alias("down")).filter("up > 1 OR up > 0 AND down > 0").isEmpty():
            if before:
                removed(spark, before)
            return now.select(F.col("u").alias("node"), F.col("v").alias("root")).union(now.select("v", "v").distinct())
        rows = now.count()
        both = now.union(now.select("v", "u"))
        least = both.groupBy("u").agg(F.min("v").alias("m"), F.count("*").alias("n")).select("u", F.least("u", "m").alias("m"), "n")
        large = _joined(both, least, ["u"], 2 * rows).filter("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).filter("u <> v").distinct()
        least = large.groupBy("u").agg(F.min("v").alias("m"), F.count("*").alias("n"))
        small = _joined(large, least, ["u"], 2 * rows).filter("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v")).union(least.select("u", "m")).distinct()
        step += 1
        if before:
            removed(spark, before)
        before, now = f"{base}-{step - 1}", written(small, f"{base}-{step}")


def _least(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """As ``components``, of all edges (u, v) at once: the larger of two roots is hung below the smaller until every edge has one root."""
    edges = pa.Table.from_batches(batches, pa.schema([("u", pa.binary()), ("v", pa.binary())])).combine_chunks()
    nodes = pc.unique(pa.chunked_array([*edges["u"].chunks, *edges["v"].chunks], pa.binary()))
    nodes = nodes.take(pc.sort_indices(nodes))
    u, v = (pc.index_in(edges[c], value_set=nodes).to_numpy() for c in ("u", "v"))
    root = np.arange(len(nodes))
    while len(u):
        x, y = root[u], root[v]
        np.minimum.at(root, np.maximum(x, y), np.minimum(x, y))
        while (root[root] != root).any():
            root = root[root]
        apart = root[u] != root[v]
        u, v = u[apart], v[apart]
    yield pa.RecordBatch.from_arrays([nodes, nodes.take(pa.array(root))], names=["node", "root"])


def _rooted(df: DataFrame, roots: DataFrame, node: str, root: str) -> DataFrame:
    """``df`` with the root of its node, which is the node itself where no link is known."""
    known = roots.select(F.col("node").alias(node), F.col("root").alias(root))
    return df.join(known, node, "left").withColumn(root, F.coalesce(root, node))


def _grown(roots: DataFrame, links: DataFrame, path: str) -> DataFrame:
    """``roots`` after more links: components of the components."""
    spark = links.sparkSession
    if links.isEmpty():
        return roots
    ends = _rooted(_rooted(links, roots, "a", "ra"), roots, "b", "rb").select(F.col("ra").alias("a"), F.col("rb").alias("b")).filter("a <> b")
    top = components(ends, f"{path}-star").withColumnRenamed("root", "top")
    counts = roots.groupBy("root").agg(F.count("*").alias("n"))
    tops = counts.join(top.withColumnRenamed("node", "root"), "root", "left").select("root", F.coalesce("top", "root").alias("top"), "n")
    old = _joined(roots, tops, ["root"], roots.count()).select("node", F.col("top").alias("root"))
    new = top.join(roots.select("node"), "node", "left_anti").select("node", F.col("top").alias("root"))
    out = written(old.union(new), path)
    removed(spark, f"{path}-star-*")
    return out


def _torn(members: DataFrame, roots: DataFrame, rows: int, path: str) -> DataFrame:
    """Members, with ``root`` and the bucket's ``main`` root, of the buckets that hold several components."""
    placed = _rooted(members.select("band", "key", "node", "doc", "size"), roots, "node", "root")
    held = placed.groupBy("band", "key", "root").agg(F.count("*").alias("n"))
    main = held.groupBy("band", "key").agg(F.max(F.struct("n", "root")).alias("top"), F.count("*").alias("parts"), F.sum("n").alias("n")).filter("parts > 1").select("band", "key", F.col("top.root").alias("main"), "n")
    return written(_joined(placed, main, ["band", "key"], rows), path)


def _faced(members: DataFrame, threshold: float) -> DataFrame:
    """Pairs (a, b, doc_a, doc_b) of ``members`` and those of their buckets' ``hubs`` that may link them to another component; only these become rows."""
    other = F.filter("hubs", lambda h: (h["hub_root"] != F.col("root")) & _can(F.col("size"), h["hub_size"], threshold))
    pairs = members.select("node", "doc", other.alias("hubs")).filter(F.size("hubs") > 0).select("node", "doc", F.explode("hubs").alias("h"))
    return pairs.select(F.col("node").alias("a"), F.col("h.hub").alias("b"), F.col("doc").alias("doc_a"), F.col("h.hub_doc").alias("doc_b"))


def _classed(docs: DataFrame, threshold: float, base: str) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Tables: sketches of ``docs``, nodes with ``n`` (their rows), and the roots of linked nodes."""
    known = written(sketches(docs), f"{base}/sketches")
    # one node per text, fetched by its least id
    nodes = written(known.filter("digest IS NOT NULL").groupBy(F.col("digest").alias("node")).agg(F.min("doc_id").alias("doc"), F.first("bands").alias("bands"), F.first("size").alias("size"), F.first("bits").alias("bits"), F.count("*").alias("n")), f"{base}/nodes")
    filed = nodes.select("node", "doc", "size", F.posexplode("bands").alias("band", "key"))
    order = F.xxhash64(F.col("node"), F.pmod("band", F.lit(ORDERS)))
    lead = filed.groupBy("band", "key").agg(F.min(F.struct(order.alias("h"), "node", "doc", "size")).alias("lead"), F.count("*").alias("n")).filter("n > 1")
    lead = written(lead.select("band", "key", F.col("lead.node").alias("lead"), F.col("lead.doc").alias("lead_doc"), F.col("lead.size").alias("lead_size"), "n"), f"{base}/leads")
    members = written(_joined(filed, lead, ["band", "key"], nodes.count() * BANDS), f"{base}/members")
    rows = members.count()
    met = members.filter("node <> lead").filter(_can("size", "lead_size", threshold))
    tried = written(met.select(F.col("node").alias("a"), F.col("lead").alias("b"), F.col("doc").alias("doc_a"), F.col("lead_doc").alias("doc_b")).distinct(), f"{base}/tried")
    links = _verified(tried, docs, threshold, f"{base}/links")
    roots = written(components(links, f"{base}/star"), f"{base}/leader-roots")
    # buckets that still hold several components: their members against the hubs
    degree = links.select(F.col("a").alias("node")).union(links.select("b")).groupBy("node").agg(F.count("*").alias("degree"))
    torn = _torn(members, roots, rows, f"{base}/torn").join(degree, "node", "left")
    hub = F.max(F.struct(F.coalesce("degree", F.lit(0)).alias("degree"), F.col("node").alias("hub"), F.col("root").alias("hub_root"), F.col("size").alias("hub_size"), F.col("doc").alias("hub_doc")))
    hubs = torn.groupBy("band", "key", F.pmod(F.xxhash64("node"), F.lit(HUBS)).alias("slice")).agg(hub.alias("h"), F.count("*").alias("n"))
    # one row per bucket with all its hubs, so that a member meets them by one row
    hubs = hubs.groupBy("band", "key").agg(F.collect_list(F.struct("h.hub", "h.hub_root", "h.hub_size", "h.hub_doc")).alias("hubs"), F.sum("n").alias("n"))
    faced = _faced(_joined(torn.select("band", "key", "node", "doc", "size", "root"), hubs, ["band", "key"], rows), threshold).distinct()
    seen = written(faced.join(tried, ["a", "b"], "left_anti"), f"{base}/met")
    roots = _grown(roots, _verified(seen, docs, threshold, f"{base}/links-hubs"), f"{base}/roots-hubs")
    # what is still apart: strays against the members of other components
    rest = written(_torn(members, roots, rows, f"{base}/apart").join(nodes.select("node", "bits", "bands"), "node").withColumn("earlier", F.expr("slice(bands, 1, band)")).drop("bands"), f"{base}/rest")
    left = rest.filter("root <> main").select("band", "key", F.col("node").alias("a"), F.col("doc").alias("doc_a"), F.col("root").alias("ra"), F.col("size").alias("na"), F.col("bits").alias("ba"), F.col("earlier").alias("ea"))
    right = rest.select("band", "key", "main", F.col("node").alias("b"), F.col("doc").alias("doc_b"), F.col("root").alias("rb"), F.col("size").alias("nb"), F.col("bits").alias("bb"), F.col("earlier").alias("eb"))
    across = left.join(right, ["band", "key"]).filter(F.expr("ra <> rb AND (rb = main OR a < b)") & _can("na", "nb", threshold) & _bits_can(threshold) & ~F.arrays_overlap("ea", "eb"))
    done = tried.select("a", "b").union(seen.select("a", "b"))
    done = done.union(done.select("b", "a"))
    across = written(across.select("a", "b", "doc_a", "doc_b").distinct().join(done, ["a", "b"], "left_anti"), f"{base}/across")
    return known, nodes, _grown(roots, _verified(across, docs, threshold, f"{base}/links-across"), f"{base}/roots")


def _rows_classed(known: DataFrame, nodes: DataFrame, roots: DataFrame, rows: DataFrame) -> DataFrame:
    """``rows`` (doc_id, digest) with the root of their text."""
    placed = _rooted(nodes.select("node", "n"), roots, "node", "root").select(F.col("node").alias("digest"), "root", "n")
    return _joined(rows, placed, ["digest"], known.count())


def _with_ids(docs: DataFrame) -> DataFrame:
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").filter("doc_id IS NOT NULL")


def near_duplicates(docs: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """doc_id, class_id (the least doc_id of its class) and class_size per document; ``docs`` has doc_id and text, other columns are ignored.

    Null and empty texts, and texts without a word, are classes of their own. Texts
    that differ in case, punctuation or spacing alone are the same. Of repeated
    doc_ids there is one row, classed by the text of least digest; their other texts
    still link. Rows without a doc_id are left out, as there is no id to report. No rows give no rows.
    """
    spark = docs.sparkSession
    base, final = scratch(spark), scratch(spark)
    known, nodes, roots = _classed(_with_ids(docs), threshold, base)
    one = written(known.groupBy("doc_id").agg(F.min("digest").alias("digest")), f"{base}/one")
    placed = written(_rows_classed(known, nodes, roots, one.filter("digest IS NOT NULL")).select("doc_id", "root"), f"{base}/placed")
    sizes = placed.groupBy("root").agg(F.min("doc_id").alias("class_id"), F.count("*").alias("class_size"))
    out = _joined(placed, sizes.withColumn("n", F.col("class_size")), ["root"], placed.count()).select("doc_id", "class_id", "class_size")
    alone = one.filter("digest IS NULL").select("doc_id", F.col("doc_id").alias("class_id"), F.lit(1).cast("long").alias("class_size"))
    out = written(out.union(alone), final)
    removed(spark, base)
    return out


def one_per_class(docs: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """The rows of ``docs``, with all their columns, of one text per class: that of the least doc_id (of one id's texts, the least digest).

    Null, empty and wordless texts are classes of their own, and rows without a
    doc_id stay. Of rows that repeat both id and text one stays; an id with several
    texts keeps those that are the first of their classes. No rows give no rows.
    """
    spark, names = docs.sparkSession, docs.columns
    base, final = scratch(spark), scratch(spark)
    known, nodes, roots = _classed(_with_ids(docs), threshold, base)
    rows = known.select("doc_id", "digest")
    placed = _rows_classed(known, nodes, roots, rows.filter("digest IS NOT NULL"))
    kept = placed.groupBy("root").agg(F.min(F.struct("doc_id", "digest")).alias("x")).select("x.doc_id", "x.digest").union(rows.filter("digest IS NULL"))
    kept = written(kept, f"{final}/kept")
    again = written(known.groupBy("doc_id").agg(F.count("*").alias("n")).filter("n > 1").select("doc_id"), f"{final}/again")
    # ids that are dropped or repeated; the rows of all others stay where they are
    odd = written(known.select("doc_id").join(kept.select("doc_id").distinct(), "doc_id", "left_anti").union(again).distinct(), f"{final}/odd")
    removed(spark, base)
    may, some = sieve(odd)(F.col("doc_id").cast("long")), docs.filter("doc_id IS NOT NULL")
    doubt = some.filter(may)
    single = some.filter(~may).union(doubt.join(odd, doubt["doc_id"].cast("long") == odd["doc_id"], "left_anti").select(*names)).union(docs.filter("doc_id IS NULL").select(*names))
    if again.isEmpty():
        return single
    # rows of repeated ids: only those of the kept texts
    mine = {"_id": F.col("doc_id").cast("long"), "_text": F.col("text")}
    several = doubt.join(again, doubt["doc_id"].cast("long") == again["doc_id"], "left_semi").select(*names)
    texts = several.select(*(x.alias(c) for c, x in mine.items())).distinct()
    right = _digested(texts).join(kept.select(F.col("doc_id").alias("_id"), F.col("digest").alias("_digest")), "_id").filter(F.expr("_found <=> _digest")).select("_id", "_text").distinct()
    several = several.dropDuplicates(["doc_id", "text"]).join(right, (F.col("doc_id").cast("long") == F.col("_id")) & F.col("text").eqNullSafe(F.col("_text")), "left_semi").select(*names)
    return single.union(several)


def _digested(texts: DataFrame) -> DataFrame:
    """``texts`` (_id, _text) with ``_found``, the digest of the words."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        alone("shingles")
        for batch in sliced(batches):
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array([digest(word_hashes(t)) for t in batch.column("_text").to_pylist()], pa.binary())], names=["_id", "_text", "_found"])

    return texts.mapInArrow(run, "_id long, _text string, _found binary")
