"""Near-duplicate classes: BagMinHash signatures, bands, exact overlap of multisets.

A text is the multiset of its shingles of five words (of all its words, where it has fewer). Each
shingle has Poisson processes over its weights, one for (0, 1] and one for each doubling
(1, 2], (2, 4] and so on, so a weight costs its logarithm; a point counts for a text if its place among the
weights is within the text's. Points fall into slots at random, and a slot keeps
its earliest point: two texts agree in a slot with the probability of their weighted Jaccard likeness.

Equal texts are one node from the start. Texts that share a band's slots are a bucket. Each bucket has a star: its members are
compared with its leader, exactly, so a bucket costs as many comparisons as it has members; links of ``threshold`` or
more make classes. Only buckets that still hold texts of several classes go on, to a star around another leader and then
to all their pairs of texts from different classes, in blocks of bounded size. So nothing but the bands' recall (a miss in 2,000 at the
threshold) loses a link, and a chain of buckets of any length costs what its buckets do. Leaders and joins are salted: no bucket, class or copied text,
however large, meets in one task.

Null and empty texts have no shingle and are copies of each other. Rows without a doc_id get a
class of their own text only if a copy has an id, else null. Repeated rows each get a row. Ties need no
order: a class is named after its least doc_id. An empty table gives no rows. Extra columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from dualmix.llm.common import Stored, hold, mix64, parts, salted, span_hash, spread_join, text_bytes, text_slices, word_bounds, word_hashes
from dualmix.llm.components import connected

SHINGLE = 5
THRESHOLD = 0.8
BANDS, ROWS = 32, 7
#: Texts of an unsettled bucket that one task compares; larger ones take a task for each pair of blocks.
BLOCK = 2_048
BLOCK_WORDS = 1_000_000
_STEP, _SLOT, _PLACE = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xA0761D6478BD642F), np.uint64(0xE7037ED1A0B428DB)


def shingles(texts: pa.Array, size: int = SHINGLE) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Distinct shingles of the texts: text number (ascending), 64-bit hash, how often it occurs."""
    data, off = text_bytes(texts)
    starts, ends, first = word_bounds(data, off)
    n = np.diff(first)
    runs = np.where(n >= size, n - size + 1, np.minimum(n, 1))
    of = np.repeat(np.arange(len(n)), runs)
    begin = np.arange(len(of)) - np.repeat(np.cumsum(runs) - runs, runs) + first[:-1][of]
    words = word_hashes(data, starts, ends)
    value = span_hash(words, begin, begin + np.minimum(size, n[of]))
    order = np.lexsort((value, of))
    of, value = of[order], value[order]
    new = np.flatnonzero(np.append(True, (of[1:] != of[:-1]) | (value[1:] != value[:-1]))) if len(of) else np.zeros(0, np.int64)
    return of[new], value[new], np.diff(np.append(new, len(of)))


def _unit(x: np.ndarray) -> np.ndarray:
    return ((x >> np.uint64(11)).astype(float) + 0.5) * 2.0**-53


def signatures(of: np.ndarray, value: np.ndarray, weight: np.ndarray, n: int, slots: int = BANDS * ROWS) -> np.ndarray:
    """Times of the earliest point in each slot, for each of ``n`` multisets; infinite for empty ones."""
    out = np.full((n, slots), np.inf)
    total = np.bincount(of, weight, minlength=n)
    due = total > 0
    reach = slots * (np.log(slots) + 3) / np.maximum(total, 1)
    deep = np.zeros(len(weight), np.int64)  # doublings that the weight reaches into
    big = weight > 1
    deep[big] = np.ceil(np.log2(weight[big])).astype(np.int64)
    while due.any():
        mine = np.flatnonzero(due[of])
        level = np.arange((deep[mine] + 1).sum()) - np.repeat(np.cumsum(deep[mine] + 1) - deep[mine] - 1, deep[mine] + 1)
        item = np.repeat(mine, deep[mine] + 1)
        key = mix64(value[item] + level.astype(np.uint64) * _PLACE)
        rate = np.where(level > 0, 2.0 ** np.maximum(level - 1, 0), 1.0)
        doc, until, time, step = of[item], reach[of[item]], np.zeros(len(item)), 0
        while len(item):
            step += 1
            draw = mix64(key + np.uint64(step * int(_STEP) & (1 << 64) - 1))
            time = time - np.log(_unit(draw)) / rate
            live = time <= until
            if not live.all():
                item, key, rate, level, doc, until, time, draw = (x[live] for x in (item, key, rate, level, doc, until, time, draw))
            place = 1 + np.floor(_unit(mix64(draw ^ _PLACE)) * rate) + np.where(level > 0, rate, 0)
            ok = place <= weight[item]
            slot = ((mix64(draw ^ _SLOT) >> np.uint64(32)) * np.uint64(slots) >> np.uint64(32)).astype(np.int64)
            at = doc * slots + slot
            np.minimum.at(out.reshape(-1), at if ok.all() else at[ok], time if ok.all() else time[ok])
        due &= np.isinf(out).any(1)  # a slot without a point so far: look further ahead
        out[due] = np.inf
        reach[due] *= 2
    return out


def band_keys(sig: np.ndarray, rows: int = ROWS) -> np.ndarray:
    bits = mix64(sig.view(np.uint64) + np.arange(sig.shape[1], dtype=np.uint64) * _STEP)
    return mix64(bits.reshape(len(sig), -1, rows).sum(2, dtype=np.uint64)).view(np.int64)


def banded(docs: DataFrame) -> DataFrame:
    """doc_id, text digest ``h`` and band keys of every row; no keys for texts without words."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hold("neardup")
        for batch in batches:
            for part in text_slices(batch):
                of, value, weight = shingles(part.column("text"))
                n = part.num_rows
                keys = band_keys(signatures(of, value, weight, n))
                some = np.bincount(of, minlength=n) > 0
                off = np.append(0, np.cumsum(some * keys.shape[1])).astype(np.int32)
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), part.column("h"), pa.ListArray.from_arrays(pa.array(off), pa.array(keys[some].reshape(-1))), pa.array(np.bincount(of, weight, minlength=n).astype(np.int64))], names=["doc_id", "h", "bands", "words"])

    text = F.coalesce("text", F.lit(""))
    return docs.select(F.col("doc_id").cast("long"), F.md5(text.cast("binary")).alias("h"), text.alias("text")).mapInArrow(run, "doc_id long, h string, bands array<long>, words long")


def _links(of: np.ndarray, element: np.ndarray, size: np.ndarray, threshold: float, side: np.ndarray, named: np.ndarray) -> list[tuple[int, int]]:
    """Links among texts (numbers 0..n) of different classes whose sets overlap enough, as many as connect what they can.

    If ``side`` has both kinds, only links between the two count.
    """
    n = len(size)
    _, which, count = np.unique(element, return_inverse=True, return_counts=True)
    shared = count[which] > 1
    of, which = of[shared], np.unique(which[shared], return_inverse=True)[1]
    width = int(which.max()) + 1 if len(which) else 0
    order = np.argsort(which, kind="stable")
    of, which = of[order], which[order]
    root = np.unique(named, return_index=True, return_inverse=True)
    root = root[1][root[2]].tolist()

    def find(x: int) -> int:
        while root[x] != x:
            root[x] = root[root[x]]
            x = root[x]
        return x

    out = []
    crossing = side.any() and not side.all()
    for r in range(0, n, 512):
        common = np.zeros((min(512, n - r), n), np.float32)
        for c in range(0, width, 2048):
            a, b = np.searchsorted(which, [c, c + 2048])
            m = np.zeros((n, min(2048, width - c)), np.float32)
            m[of[a:b], which[a:b] - c] = 1
            common += m[r : r + 512] @ m.T
        i, j = np.nonzero(common >= threshold * (size[r : r + 512, None] + size[None, :] - common) - 1e-6 * size[None, :])
        i += r
        ok = (i < j) & (named[i] != named[j])
        ok &= (side[i] != side[j]) | (not crossing)
        for x, y in zip(i[ok].tolist(), j[ok].tolist()):
            p, q = find(x), find(y)
            if p != q:
                root[max(p, q)] = min(p, q)
                out.append((x, y))
    return out


def _elements(value: np.ndarray, weight: np.ndarray) -> np.ndarray:
    """An element for each occurrence of each shingle, so that overlaps of multisets are those of sets."""
    each = np.arange(weight.sum()) - np.repeat(np.cumsum(weight) - weight, weight)
    return mix64(np.repeat(value, weight) + each.astype(np.uint64) * _STEP)


def exact_links(group: pa.Table, threshold: float = THRESHOLD) -> pa.Table:
    """Links of ``threshold`` or more among the texts of one block of a bucket (or between two blocks)."""
    hold("neardup")
    _, once = np.unique(group["doc_id"].to_numpy(), return_index=True)  # rows may repeat
    group = group.take(pa.array(once))
    ids, side = group["doc_id"].to_numpy(), (group["block"].to_numpy() != group["p"].to_numpy())
    of, value, weight = shingles(group["text"].combine_chunks())
    element = _elements(value, weight)
    of = np.repeat(of, weight)
    size = np.bincount(of, minlength=len(ids)).astype(np.float32)
    found = _links(of, element, size, threshold, side, group["class"].to_numpy())
    u, v = np.array(found, np.int64).reshape(-1, 2).T
    return pa.table({"u": pa.array(ids[u], pa.int64()), "v": pa.array(ids[v], pa.int64())})


def overlaps(left: pa.Array, right: pa.Array) -> np.ndarray:
    """The weighted Jaccard likeness of each text of ``left`` and the one beside it."""
    n, keys, sizes = len(left), [], []
    for side in (left, right):
        of, value, weight = shingles(side)
        element = _elements(value, weight)
        of = np.repeat(of, weight)
        sizes.append(np.bincount(of, minlength=n))
        keys.append((of, element))
    of, element = (np.concatenate(x) for x in zip(*keys))
    order = np.lexsort((element, of))
    of, element = of[order], element[order]
    both = (of[1:] == of[:-1]) & (element[1:] == element[:-1])
    common = np.bincount(of[1:][both], minlength=n)
    return common / np.maximum(sizes[0] + sizes[1] - common, 1)


def stars(members: DataFrame, salts: int, turn: int = 0) -> DataFrame:
    """Pairs (u, v) that link the members (key, doc_id) of every bucket to a leader, one pair fewer than it has members.

    A bucket's members meet a leader of their salt, and those leaders one of the bucket. Another ``turn`` takes other leaders.
    """
    rank = F.struct(F.xxhash64("doc_id", F.lit(turn)) if turn else F.lit(0).alias("r"), F.col("doc_id"))
    ranked = salted(members.select("key", "doc_id"), "doc_id", salts).withColumn("rank", rank)
    low = ranked.withColumn("lead", F.min("rank").over(Window.partitionBy("key", "salt")))
    high = low.where(F.col("rank") == F.col("lead")).select("key", "doc_id", "rank").withColumn("lead", F.min("rank").over(Window.partitionBy("key")))
    pairs = low.select("doc_id", F.col("lead.doc_id").alias("v")).union(high.select("doc_id", F.col("lead.doc_id").alias("v")))
    return pairs.where(F.col("doc_id") != F.col("v")).select(F.greatest("doc_id", "v").alias("u"), F.least("doc_id", "v").alias("v")).distinct()


def verified(pairs: DataFrame, texts: DataFrame, threshold: float) -> DataFrame:
    """The pairs (u, v) whose texts are alike enough."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hold("neardup")
        for batch in batches:
            for part in text_slices(batch, "left"):
                alike = overlaps(part.column("left"), part.column("right"))
                yield part.select(["u", "v"]).filter(pa.array(alike >= threshold - 1e-9))

    left = pairs.select(F.col("u").alias("doc_id"), F.col("v").alias("key")).join(texts, "doc_id").withColumnRenamed("text", "left")
    both = spread_join(left, texts.select(F.col("doc_id").alias("key"), F.col("text").alias("right")), ["key"], "doc_id")
    return both.select(F.col("doc_id").alias("u"), F.col("key").alias("v"), "left", "right").mapInArrow(run, "u long, v long")


def unsettled(members: DataFrame) -> DataFrame:
    """The members (key, doc_id, words, class) of buckets of more than two whose texts are of several classes; of buckets with the same texts, one."""
    h = F.xxhash64("doc_id")
    total = members.groupBy("key").agg(F.count(F.lit(1)).alias("n"), F.sum("words").alias("words"), F.min("class").alias("a"), F.max("class").alias("b"), F.sum(h % 1_000_003).alias("s"), F.sum(F.shiftright(h, 21) % 999_983).alias("s2"))
    total = total.where((F.col("a") != F.col("b")) & (F.col("n") > 2))
    one = total.groupBy("n", "s", "s2", "a", "b").agg(F.min("key").alias("key"), F.first("words").alias("all_words")).select("key", "n", "all_words")
    return spread_join(members, one, ["key"], "doc_id")


def buckets(keyed: DataFrame) -> DataFrame:
    """The rows (key, doc_id, words) whose key another row has too."""
    many = keyed.groupBy("key").agg(F.count(F.lit(1)).alias("all")).where("all > 1").select("key")
    return spread_join(keyed, many, ["key"], "doc_id")


def classes(docs: DataFrame, threshold: float = THRESHOLD, block: int = BLOCK) -> DataFrame:
    """doc_id and class_id (the least doc_id of its class) of every row of ``docs`` (doc_id, text)."""
    store, salts = Stored(docs.sparkSession, "neardup"), parts(docs)
    rows = store.put("bands", banded(docs))
    copies = rows.groupBy("h").agg(F.min("doc_id").alias("node"))
    nodes = store.put("nodes", rows.join(copies.withColumnRenamed("h", "g"), (F.col("h") == F.col("g")) & (F.col("doc_id") == F.col("node")), "left_semi").select("doc_id", "bands", "words").dropDuplicates(["doc_id"]))
    members = store.put("members", buckets(nodes.select("doc_id", "words", F.explode("bands").alias("key"))))
    texts = docs.select(F.col("doc_id").cast("long"), "text").dropDuplicates(["doc_id"])
    links, live = None, members
    for turn in range(3):
        if turn < 2:
            found = verified(stars(live, salts, turn), texts, threshold)
        else:
            k = F.ceil(F.greatest(F.col("n") / F.lit(block), F.col("all_words") / F.lit(BLOCK_WORDS))).cast("int")
            dealt = live.withColumn("k", k).withColumn("block", F.pmod(F.xxhash64("doc_id"), F.col("k")).cast("int"))
            # block b meets every other once, and itself (in a task of its own, or in the only one)
            pairs = F.transform(F.sequence(F.lit(0), F.col("k") - 1), lambda j: F.struct(F.least("block", j).alias("p"), F.greatest("block", j).alias("q")))
            dealt = dealt.select("doc_id", F.col("key").alias("part"), "class", "block", F.explode(pairs).alias("pq")).select("doc_id", "part", "class", "block", "pq.p", "pq.q")
            found = dealt.join(texts, "doc_id").groupBy("part", "p", "q").applyInArrow(lambda t: exact_links(t, threshold), "u long, v long")
        found = store.put(f"found-{turn}", found)
        links = found if links is None else links.union(found)
        named = connected(links, store, f"links-{turn}")
        if turn == 2:
            break
        classed = members.join(named.select(F.col("u").alias("doc_id"), F.col("v").alias("name")), "doc_id", "left").withColumn("class", F.coalesce("name", "doc_id")).drop("name")
        live = store.put(f"live-{turn}", unsettled(classed))
        if live.isEmpty():
            break
    store.drop("nodes")
    store.drop("members")
    final = copies.join(named, copies["node"] == named["u"], "left").select("h", F.coalesce("v", "node").alias("class_id"))
    return spread_join(rows.select("doc_id", "h"), final, ["h"], "doc_id").select("doc_id", "class_id")


def keep_one(docs: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """``docs`` without the documents that aren't the least of their class; rows without an id stay."""
    gone = classes(docs, threshold).where(F.col("doc_id") != F.col("class_id")).select(F.col("doc_id").alias("_gone")).distinct()
    return docs.join(gone, docs["doc_id"] == gone["_gone"], "left_anti")
