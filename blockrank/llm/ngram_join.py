"""Exact Jaccard join on word 5-gram sets by vertical partitioning, and its components.

All n-grams have one global order: those no other set has first, then by how
many have them, the frequent ones of the whole corpus last. The order is cut
into fragments; partial overlaps are counted fragment by fragment and summed
for each pair.

Which pairs to count is found without pairs of a group:

* documents with equal sets become one node first;
* screening: some fragments are counted for all nodes. A set that reaches the
  threshold with any other leaves at most a quarter of its n-grams unshared, so
  a set with more than that unshared in these fragments alone is done;
* for the sets that are left all n-grams are counted, which gives the order.
  Two sets that reach the threshold share an n-gram in their heads (their first
  quarter and one more). A set whose unshared n-grams fill its head is done; so
  is an n-gram of a head that lies too late for the sizes of all its partners;
* of the nodes that share a head n-gram, each is first compared with one hub
  only (the node whose n-grams are most frequent, typically the original of a
  group of near copies). The links found give components;
* then nodes that share a head n-gram but not yet a component are compared
  with each other. Pairs inside a component cannot change it, so the
  components are exact. Copies with edits of their own do not meet here: their
  edits come first in the order, and what they share lies too late.

The frequency table of the corpus is bounded (``HEAVY_LIMIT``) and affects
speed only. N-grams are 64-bit hashes of their words; a node is the 64-bit
hash of its sorted set.

Defined results: null, empty and blank texts have an empty set, no links and
themselves as component. Fewer words than five: the whole sequence is the one
n-gram. Rows that repeat a doc_id are kept, one output row for each input row.
A null doc_id never names a component unless all of its documents are null.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..shipping import ship
from .common import Growing, WordIndex, bitmap_filter, give_back, mix64, release, runs_of, settle, split_words, table, text_bytes
from .components import components

WORDS = 5
PERCENT = 75
#: N-grams in the frequency table, most frequent first; it orders, it never excludes.
HEAVY_LIMIT = 1 << 19
#: N-grams of one local count, and how often one must occur there to be reported.
LOCAL_TOKENS, LOCAL_LEAST = 1_000_000, 3
#: Fragments of n-grams that are not in the table, by hash; those of the table make two more.
LIGHT_FRAGMENTS = 8
#: Fragments counted for all sets: an unshared quarter shows in them where about two thirds of a set are unshared.
SCREENED = 3

_ODD = np.array([0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0xD6E8FEB86659FD93, 0xFF51AFD7ED558CCD], np.uint64)


class Shingler:
    """N-gram hash sets of texts, a batch at a time."""

    def __init__(self):
        import xxhash

        self.hashes = Growing(np.uint64)

        def learn(words, first):
            if first:
                self.hashes.clear()
            self.hashes.extend(np.fromiter(map(xxhash.xxh3_64_intdigest, words), np.uint64, len(words)))

        self.index = WordIndex(learn, 100_000)

    def sets(self, texts: list[bytes]) -> list[np.ndarray]:
        """The sorted distinct n-gram hashes of each text."""
        self.index.start_batch()
        words, at, n = split_words(texts)
        ends = np.cumsum(n)
        if not words:
            return [np.empty(0, np.uint64)] * len(texts)
        at = self.index(words)[at]
        h = self.hashes.view()[at]
        padded = np.concatenate([h, np.zeros(WORDS, np.uint64)])
        grams = np.zeros(len(h), np.uint64)
        for i in range(WORDS):
            grams += padded[i : i + len(h)] * _ODD[i]
        grams = mix64(grams)
        out = []
        for count, end in zip(n.tolist(), ends.tolist(), strict=True):
            if count >= WORDS:
                out.append(np.unique(grams[end - count : end - WORDS + 1]))
            elif count:
                few = (h[end - count : end] * _ODD[:count]).sum(dtype=np.uint64) + np.uint64(count)
                out.append(mix64(np.array([few ^ np.uint64(0x5851F42D4C957F2D)], np.uint64)))
            else:
                out.append(np.empty(0, np.uint64))
        return out


def signature(grams: np.ndarray) -> int:
    import xxhash

    return xxhash.xxh3_64_intdigest(grams.tobytes()) - (1 << 63)


def _batches(batches, text_at: int):
    """Pieces of Arrow batches: the batch, the piece's rows, its texts."""
    for batch in batches:
        for at in range(0, batch.num_rows, 1000):
            texts = text_bytes(batch.column(text_at).slice(at, 1000))
            for a, b in runs_of(list(map(len, texts)), 1_000_000):
                yield batch, at + a, at + b, texts[a:b]


def _measured(batches):
    """For each document its set's size and signature; and locally frequent n-grams."""
    import pyarrow as pa

    names = ["doc_id", "n_shingles", "sig", "token", "seen"]
    shingler, seen, pool, pooled = Shingler(), set(), [], 0

    def flush():
        tokens, counts = np.unique(np.concatenate(pool), return_counts=True)
        many = counts >= LOCAL_LEAST
        k = int(many.sum())
        blank = [pa.nulls(k, pa.int64())] * 3
        return pa.RecordBatch.from_arrays([*blank, pa.array(tokens[many].view(np.int64)), pa.array(counts[many])], names=names)

    for batch, a, b, texts in _batches(batches, 1):
        sets = shingler.sets(texts)
        sigs = [signature(s) if len(s) else None for s in sets]
        for s, sig in zip(sets, sigs, strict=True):
            if len(s) and sig not in seen:
                seen.add(sig)
                pool.append(s)
                pooled += len(s)
        if pooled >= LOCAL_TOKENS:
            yield flush()
            seen, pool, pooled = set(), [], 0
        m = len(texts)
        yield pa.RecordBatch.from_arrays(
            [batch.column(0).slice(a, b - a), pa.array(list(map(len, sets)), pa.int64()), pa.array(sigs, pa.int64()), pa.nulls(m, pa.int64()), pa.nulls(m, pa.int64())], names=names)
    if pool:
        yield flush()
    del shingler, seen, pool
    give_back()


class Order:
    """The global n-gram order: by frequency where it is known, then by hash."""

    def __init__(self, tokens: np.ndarray, counts: np.ndarray):
        by = np.argsort(tokens)
        self.tokens, self.counts = tokens[by], counts[by].astype(np.int32)

    def frequency(self, grams: np.ndarray) -> np.ndarray:
        if not len(self.tokens):
            return np.zeros(len(grams), np.int32)
        at = np.minimum(np.searchsorted(self.tokens, grams), len(self.tokens) - 1)
        return np.where(self.tokens[at] == grams, self.counts[at], 0)

    def fragment(self, grams: np.ndarray, frequency: np.ndarray) -> np.ndarray:
        light = (grams >> np.uint64(32)) * np.uint64(LIGHT_FRAGMENTS) >> np.uint64(32)
        return np.where(frequency == 0, light.astype(np.int64), LIGHT_FRAGMENTS + (frequency > 64))


def head_length(n: int, percent: int) -> int:
    return n - -(-n * percent // 100) + 1


def _distinct_sets(batches, shingler: Shingler):
    """The sets of an Arrow stream of texts, equal ones of a task mostly once, with their signatures."""
    done = set()
    for _, _, _, texts in _batches(batches, 0):
        found = []
        for s in shingler.sets(texts):
            if len(s) and (sig := signature(s)) not in done:
                done.add(sig)
                found.append((s, sig))
        if len(done) > 500_000:
            done = set()
        if found:
            yield found


def _repeated(values, lengths, dtype):
    return np.repeat(np.array(values, dtype), lengths)


def screened(docs: DataFrame, order, percent: int) -> DataFrame:
    """(sig) of the sets that the first fragments cannot rule out."""

    def run(batches):
        import pyarrow as pa

        for found in _distinct_sets(batches, Shingler()):
            rows = []
            for s, sig in found:
                few = s[: np.searchsorted(s, np.uint64((SCREENED << 64) // LIGHT_FRAGMENTS))]
                few = few[order.value.frequency(few) == 0]
                need = len(few) - (head_length(len(s), percent) - 1)
                if need <= 0:  # nothing can rule it out: a row of its own says so, where its n-grams may all be unshared
                    few, need = np.append(few, np.array([sig], np.int64).view(np.uint64)), 0
                rows.append((few, sig, need))
            n = [len(r[0]) for r in rows]
            yield pa.RecordBatch.from_arrays(
                [pa.array(np.concatenate([r[0] for r in rows]).view(np.int64)), pa.array(_repeated([r[1] for r in rows], n, np.int64)), pa.array(_repeated([r[2] for r in rows], n, np.int32))], names=["token", "sig", "need"])
        give_back()

    found = docs.select("text").mapInArrow(run, "token long, sig long, need int")
    by_token = Window.partitionBy("token").orderBy("sig")  # not in the table, so of bounded share: no window is large
    everyone = by_token.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    listed = found.select("sig", "need", F.first("sig").over(everyone).alias("low"), F.last("sig").over(everyone).alias("high"), F.lag("sig").over(by_token).alias("same"))
    shared = listed.where("need = 0 or (low < high and not (sig <=> same))").groupBy("sig").agg(F.count("*").alias("k"), F.max("need").alias("need"))
    return shared.where("k >= need").select("sig")


def heads(docs: DataFrame, order, percent: int) -> DataFrame:
    """(token, sig, n, pos, weight), written down: the head of every set, but for n-grams that no other set has."""

    def run(batches):
        import pyarrow as pa

        names = ["token", "sig", "n", "light", "pos", "heavy"]
        for found in _distinct_sets(batches, Shingler()):
            rows = []
            for s, sig in found:
                freq = order.value.frequency(s)
                few = s[freq == 0]
                many, seen = s[freq > 0], freq[freq > 0]
                late = many[np.lexsort((many, seen))[: max(0, head_length(len(s), percent) - len(few))]]
                rows.append((np.concatenate([few, late]), sig, len(s), len(few), np.concatenate([np.full(len(few), -1), len(few) + np.arange(len(late))]), float(np.log2(1.0 + seen).sum())))
            n = [len(r[0]) for r in rows]
            yield pa.RecordBatch.from_arrays(
                [pa.array(np.concatenate([r[0] for r in rows]).view(np.int64)), *(pa.array(_repeated([r[i] for r in rows], n, t)) for i, t in ((1, np.int64), (2, np.int32), (3, np.int32))),
                 pa.array(np.concatenate([r[4] for r in rows]).astype(np.int32)), pa.array(_repeated([r[5] for r in rows], n, np.float32))], names=names)
        give_back()

    found = settle(docs.select("text").mapInArrow(run, "token long, sig long, n int, light int, pos int, heavy float"), "ngrams")
    by_token = Window.partitionBy("token").orderBy("sig")
    everyone = by_token.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    light = found.where("pos < 0").select("token", "sig", "n", "light", "heavy", F.first("sig").over(everyone).alias("low"), F.last("sig").over(everyone).alias("high"),
                                           F.lag("sig").over(by_token).alias("same"), F.count("*").over(everyone).alias("c"))
    shared = light.where("low < high and not (sig <=> same)").select("token", "sig", "n", "light", "heavy", "c")
    in_set = Window.partitionBy("sig").orderBy("c", "token")
    whole = in_set.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    placed = shared.select("token", "sig", "n", (F.col("light") - F.count("*").over(whole) + F.row_number().over(in_set) - 1).cast("int").alias("pos"),
                           ((F.col("heavy") + F.sum(F.log2("c")).over(whole)) / F.col("n")).cast("float").alias("weight"))
    placed = placed.where(F.col("pos") <= F.col("n") - F.ceil(F.col("n") * percent / 100))
    late = found.where("pos >= 0").select("token", "sig", "n", "pos", (F.col("heavy") / F.col("n")).cast("float").alias("weight")).distinct()
    out = settle(placed.union(late), "heads")
    release(docs.sparkSession, found)
    return out


def _room(percent: int):
    """The size up to which a set can reach the threshold with this one, if they share nothing before this place."""
    return F.expr(f"((n - pos) * {100 + percent} - n * {percent}) div {percent}")


def _with_partners(members: DataFrame, percent: int) -> DataFrame:
    """Places that some other set of the n-gram allows: early enough for the smallest, large enough for the earliest."""
    least = members.groupBy("token").agg(F.min("n").alias("least"), F.max(_room(percent)).alias("most"), F.min("sig").alias("low"), F.max("sig").alias("high"))
    least = least.where("low < high and least <= most").select("token", "least", "most")
    return members.join(least, "token").where((F.col("least") <= _room(percent)) & (F.col("n") <= F.col("most"))).drop("least", "most")


def _possible(percent: int):
    """Of two sets that share the n-gram at these places of their heads: can they reach the threshold?"""
    need = F.ceil((F.col("na") + F.col("nb")) * percent / (100 + percent))
    return F.least(F.col("na") - F.col("pa"), F.col("nb") - F.col("pb")) >= need


def overlaps(docs: DataFrame, nodes: DataFrame, pairs: DataFrame, order) -> DataFrame:
    """(a, b, na, nb, common) for ``pairs(a, b, na, nb)``: partial overlaps
    counted in each fragment of the order, then summed; and the table of pieces."""
    ends = pairs.select(F.col("a").alias("sig")).union(pairs.select(F.col("b").alias("sig"))).distinct()
    reps = settle(ends.join(nodes.select("sig", "rep"), "sig"), "reps")

    def run(batches):
        import pyarrow as pa

        shingler = Shingler()
        for batch in batches:
            for _, _, _, texts in _batches([batch], 0):
                sig, frag, tokens = [], [], []
                for s in shingler.sets(texts):
                    if not len(s):
                        continue
                    at = order.value.fragment(s, order.value.frequency(s))
                    for f in np.unique(at).tolist():
                        sig.append(signature(s))
                        frag.append(f)
                        tokens.append(s[at == f].view(np.int64))
                if sig:
                    offsets = np.concatenate([[0], np.cumsum([len(t) for t in tokens])]).astype(np.int32)
                    yield pa.RecordBatch.from_arrays(
                        [pa.array(sig, pa.int64()), pa.array(frag, pa.int32()), pa.ListArray.from_arrays(pa.array(offsets), pa.array(np.concatenate(tokens)))], names=["sig", "frag", "tokens"])

    pieces = settle(bitmap_filter(docs.select("doc_id", "text"), "doc_id", reps, "rep").select("text").mapInArrow(run, "sig long, frag int, tokens array<long>"), "pieces", ["frag"])
    some = pieces.select(F.col("sig").alias("a"), "frag", "tokens")
    left = pairs.join(some, "a").repartition("b", "frag")
    both = left.join(pieces.select(F.col("sig").alias("b"), "frag", F.col("tokens").alias("others")), ["b", "frag"])
    part = both.select("a", "b", "na", "nb", "frag", F.size(F.array_intersect("tokens", "others")).alias("common"))
    counted = part.groupBy("a", "b", "na", "nb", "frag").agg(F.max("common").alias("common"))
    return counted.groupBy("a", "b", "na", "nb").agg(F.sum("common").alias("common")), pieces


def links(docs: DataFrame, nodes: DataFrame, pairs: DataFrame, order, percent: int) -> DataFrame:
    reach = F.col("common") * (100 + percent) >= (F.col("na") + F.col("nb")) * percent
    counted, pieces = overlaps(docs, nodes, pairs, order)
    found = settle(counted.where(reach).select("a", "b"), "found")
    release(docs.sparkSession, pieces)
    return found


def near_duplicates(docs: DataFrame, percent: int = PERCENT) -> DataFrame:
    """(doc_id, n_shingles, component_id), a row for each row of ``docs(doc_id, text)``."""
    spark = docs.sparkSession
    ship(spark)
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    measured = settle(docs.mapInArrow(_measured, "doc_id long, n_shingles long, sig long, token long, seen long"), "sets")
    sized = measured.where("token is null").select("doc_id", "n_shingles", "sig")
    heavy = measured.where("token is not null").groupBy("token").agg(F.sum("seen").alias("seen"))
    heavy = heavy.orderBy(F.desc("seen"), "token").limit(HEAVY_LIMIT).toPandas()
    order = spark.sparkContext.broadcast(Order(heavy["token"].to_numpy(np.int64).view(np.uint64), heavy["seen"].to_numpy(np.int64)))
    nodes = settle(sized.where("sig is not null").groupBy("sig").agg(F.min("doc_id").alias("rep")), "nodes")

    left = settle(screened(docs, order, percent).join(nodes, "sig"), "left")
    head = heads(bitmap_filter(docs, "doc_id", left, "rep"), order, percent)
    members = settle(_with_partners(head, percent), "members")
    release(spark, left, head)
    hubs = members.groupBy("token").agg(
        F.max(F.struct("weight", "sig", "n", "pos")).alias("hub"), F.min("sig").alias("low"), F.max("sig").alias("high")).where("low < high")
    hubs = settle(hubs.select("token", F.col("hub.sig").alias("hub"), F.col("hub.n").alias("hub_n"), F.col("hub.pos").alias("hub_pos")), "hubs")
    star = members.join(hubs, "token").where("sig <> hub").select(
        F.col("hub").alias("a"), F.col("sig").alias("b"), F.col("hub_n").alias("na"), F.col("n").alias("nb"), F.col("hub_pos").alias("pa"), F.col("pos").alias("pb"))
    star = settle(star.where(_possible(percent)).select("a", "b", "na", "nb").distinct(), "star")
    found = links(docs, nodes, star, order, percent)
    first = settle(components(found), "comp")

    placed = settle(members.join(hubs.select("token"), "token").join(first.withColumnRenamed("node", "sig"), "sig", "left").select(
        "token", "sig", "n", "pos", F.coalesce("component", "sig").alias("comp")), "placed")
    crowd = placed.groupBy("token", "comp").count()
    crowd = crowd.groupBy("token").agg(F.max(F.struct("count", "comp")).alias("top"), F.count("*").alias("k")).where("k > 1")
    crowd = settle(crowd.select("token", F.col("top.comp").alias("top")), "crowd")
    left = placed.join(crowd, "token").select("token", F.col("sig").alias("a"), F.col("n").alias("na"), F.col("pos").alias("pa"), F.col("comp").alias("ca"), "top")
    minor = settle(left.where("ca <> top"), "minor")
    rest = left.select(F.col("token").alias("token_b"), F.col("a").alias("b"), F.col("na").alias("nb"), F.col("pa").alias("pb"), F.col("ca").alias("cb"), F.col("top").alias("top_b"))
    once = (F.col("cb") == F.col("top_b")) | (F.col("a") < F.col("b"))
    more = minor.join(settle(rest, "rest"), (F.col("token") == F.col("token_b")) & (F.col("ca") != F.col("cb")) & once & _possible(percent))
    more = more.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b"), F.when(F.col("a") > F.col("b"), F.col("na")).otherwise(F.col("nb")).alias("na"),
                       F.when(F.col("a") > F.col("b"), F.col("nb")).otherwise(F.col("na")).alias("nb")).distinct()
    tried = star.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct()
    more = settle(more.join(tried, ["a", "b"], "left_anti"), "more")
    release(spark, members, placed, minor)
    comp = first
    if not more.isEmpty():
        extra = links(docs, nodes, more, order, percent)
        if not extra.isEmpty():
            comp = settle(components(found.union(extra)), "comp")

    named = settle(nodes.join(comp.withColumnRenamed("node", "sig"), "sig", "left").select("sig", "rep", F.coalesce("component", "sig").alias("comp")), "named")
    lowest = settle(named.groupBy("comp").agg(F.min("rep").alias("component_id")), "lowest")
    named = settle(named.join(lowest, "comp").select("sig", "component_id"), "classes")
    return sized.join(named, "sig", "left").select("doc_id", "n_shingles", F.coalesce("component_id", "doc_id").alias("component_id"))


def op10_ngram_join(spark, sf_dir: str) -> DataFrame:
    return near_duplicates(table(spark, sf_dir, "documents").select("doc_id", "text"))


QUERIES = {"op10_ngram_join": op10_ngram_join}
