"""Token ids in a binary store of patched frame-of-reference blocks.

Format. A store is a folder with two Parquet data sets, written by Spark's
committer, so that a lost executor or a repeated task leaves no torn file:

``containers``  part, number (of the container in its part), start (ids of the
                part before it), n, doc_ids, sizes (ids of each document),
                block_starts (where each block begins in the payload), payload
``parts``       part, base (ids of all parts before it)

A container holds whole documents and about ``CONTAINER`` ids in blocks of
``BLOCK`` ids, so it is read back by itself, and any id range from the blocks
that ``block_starts`` indexes. A block is little-endian: ids in it (uint32),
their minimum (uint32), bit width (uint8), number of exceptions (uint32), the
packed low bits (most significant first), then the places (uint16) and the high
bits (uint32) of the exceptions. The width is that of the ``PERCENTILE``-th
largest difference from the minimum; a larger difference keeps its low bits in
place and its high bits in the exception list.

Documents lie in ascending doc_id order (nulls first); parts are ranges of
that order. Defined results: null and empty texts have the end id only. Rows
that repeat a doc_id are stored one after the other, in an order their texts
alone decide; a part boundary may lie between them, so no id is too frequent
for one task. An empty table gives an empty store.
"""

from __future__ import annotations

import re
import uuid

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import Growing, WordIndex, give_back, kept, ragged, runs_of, scratch_root, ship, split_words, table, text_bytes

END_ID = 2
BLOCK = 4096
CONTAINER = 1 << 18
PERCENTILE = 98
TOKENIZER = "word_bpe_49k.json"
#: UTF-8 bytes in a range of documents that one task encodes, about.
PART_BYTES = 32_000_000
#: Words whose ids a worker keeps, some two hundred bytes each; beyond that it starts anew.
KNOWN = 250_000
_HEAD = np.dtype([("n", "<u4"), ("low", "<u4"), ("width", "u1"), ("odd", "<u4")])


def pack(ids: np.ndarray, percentile: int = PERCENTILE) -> bytes:
    """One block of at most 65,536 ids."""
    n = len(ids)
    if not n:
        return np.zeros(1, _HEAD).tobytes()
    low = int(ids.min())
    diff = ids.astype(np.uint32) - np.uint32(low)
    at = max(0, -(-n * percentile // 100) - 1)
    width = int(np.partition(diff, at)[at]).bit_length()
    odd = np.flatnonzero(diff >> np.uint32(width)) if width < 32 else np.empty(0, np.int64)
    bits = np.unpackbits(diff.astype(">u4").view(np.uint8).reshape(n, 4), axis=1)[:, 32 - width :]
    head = np.zeros(1, _HEAD)
    head[0] = (n, low, width, len(odd))
    return b"".join([head.tobytes(), np.packbits(bits).tobytes(), odd.astype("<u2").tobytes(), (diff[odd] >> np.uint32(width)).astype("<u4").tobytes()])


def unpack(payload: bytes, at: int = 0) -> np.ndarray:
    """The ids of the block that begins at byte ``at``."""
    n, low, width, odd = (int(x) for x in np.frombuffer(payload, _HEAD, 1, at)[0])
    at += _HEAD.itemsize
    size = -(-n * width // 8)
    wide = np.zeros((n, 32), np.uint8)
    wide[:, 32 - width :] = np.unpackbits(np.frombuffer(payload, np.uint8, size, at), count=n * width).reshape(n, width)
    diff = np.packbits(wide, axis=1).view(">u4").ravel().astype(np.uint32)
    at += size
    places = np.frombuffer(payload, "<u2", odd, at)
    high = np.frombuffer(payload, "<u4", odd, at + 2 * odd)
    diff[places] |= high << np.uint32(width)
    return diff + np.uint32(low)


class WordEncoder:
    """Token ids by the tokenizers library, called for distinct words only.

    The vocabulary drops white space and never joins across it, so a text's
    ids are those of its words; special strings hold no white space either. It
    lower-cases, and ends a run of letters or digits where punctuation begins:
    so words are looked up in lower case (but in texts that may hold a special
    string) and without the punctuation that closes them, which is a word of
    its own here. Words not met before go to the library many at a time, with
    ``|`` between them: a run of its own that only it becomes the id of.
    """

    #: It opens with the punctuation itself, which a search jumps to; what stands before is looked at there only.
    _close = re.compile(rb"[.,!?;:#%&$*](?:(?<=[a-z0-9][.,!?;:#%&$*])|(?<=\xc3[\x80-\x96\x98-\xb6\xb8-\xbf][.,!?;:#%&$*]))[.,!?;:#%&$*]*(?=[\x20\x09-\x0D]|\Z)")
    _together = 50

    def __init__(self, path: str):
        import os

        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        (self.bar,) = self.tokenizer.encode("|", add_special_tokens=False).ids
        self.flat, self.starts, self.counts = Growing(np.uint32), Growing(np.int64), Growing(np.int64)
        self.index = WordIndex(self._learn, KNOWN)

    def _learn(self, words, first):
        if first:
            for x in (self.flat, self.starts, self.counts):
                x.clear()
        alone = [w for w in words if b"|" in w]
        apart = [w for w in words if b"|" not in w]
        words[:] = apart + alone
        encode = self.tokenizer.encode_batch_fast
        for i in range(0, len(apart), 20 * self._together):  # an Encoding holds far more than its ids
            some = [w.decode() for w in apart[i : i + 20 * self._together]]
            lines = [" | ".join([*some[j : j + self._together], ""]) for j in range(0, len(some), self._together)]
            ids = np.array([x for e in encode(lines, add_special_tokens=False) for x in e.ids], np.uint32)
            bars = np.flatnonzero(ids == self.bar)
            self._take(np.delete(ids, bars), np.diff(bars, prepend=-1) - 1)
        for i in range(0, len(alone), 1000):
            got = [e.ids for e in encode([w.decode() for w in alone[i : i + 1000]], add_special_tokens=False)]
            self._take(np.array([x for ids in got for x in ids], np.uint32), np.fromiter(map(len, got), np.int64, len(got)))

    def _take(self, ids: np.ndarray, n: np.ndarray) -> None:
        self.starts.extend(self.flat.n + np.cumsum(n) - n)
        self.counts.extend(n)
        self.flat.extend(ids)

    def encode(self, texts: list[bytes], end_id: int) -> tuple[np.ndarray, np.ndarray]:
        """All ids, an end id after each text, and the ids of each text."""
        self.index.start_batch()
        words, at, n_words = split_words([t if b"<|" in t else self._close.sub(rb" \g<0>", t.lower()) for t in texts], lower=False)
        at = self.index(words)[at]
        counts = self.counts.view()[at] if len(words) else np.empty(0, np.int64)
        ids = self.flat.view()[ragged(self.starts.view()[at], counts)] if len(words) else np.empty(0, np.uint32)
        upto = np.concatenate([[0], np.cumsum(counts)])
        ends = np.cumsum(n_words)
        sizes = upto[ends] - upto[ends - n_words]
        out = np.insert(ids, np.cumsum(sizes), np.uint32(end_id)) if len(sizes) else ids
        return out.astype(np.uint32), sizes + 1


def encoder_of(name: str) -> WordEncoder:
    """The encoder of this worker, with the words it has met."""
    encoders = kept("token_store")
    if name not in encoders:
        encoders[name] = WordEncoder(tokenizer_path(name))
    return encoders[name]


def tokenizer_path(name: str) -> str:
    from blockrank import _tokenizer_assets

    return _tokenizer_assets.path(name)


def write(docs: DataFrame, path: str, tokenizer: str = TOKENIZER, end_id: int = END_ID, block: int = BLOCK) -> None:
    """Encode ``docs(doc_id, text)`` and write them as a store at ``path``.

    Rows are dealt into parts by ranges of doc_id (and, where an id repeats, of
    its texts' hashes) and sorted; each part is encoded and packed where it lies.
    Its place in the whole is the sum of the parts before it, taken from one
    small row for each part.
    """
    spark = docs.sparkSession
    ship(spark)
    size = docs.agg(F.coalesce(F.sum(F.octet_length("text")), F.lit(0))).first()[0]
    parts = max(1, -(-size // PART_BYTES), int(spark.conf.get("spark.sql.shuffle.partitions")) // 2)
    place = [F.col("doc_id").asc_nulls_first(), F.col("_h").asc_nulls_first()]
    dealt = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text", F.xxhash64("text").alias("_h"), F.monotonically_increasing_id().alias("_salt"))
    dealt = dealt.repartitionByRange(parts, *place, "_salt").sortWithinPartitions(*place, "text").select("doc_id", "text")

    def packed(batches):
        import pyarrow as pa
        from pyspark import TaskContext

        part = TaskContext.get().partitionId()
        encoder = encoder_of(tokenizer)
        held, doc_ids, sizes, number, start = [], [], [], 0, 0

        def container():
            nonlocal held, doc_ids, sizes, number, start
            ids = np.concatenate(held)
            blocks = [pack(ids[a : a + block]) for a in range(0, len(ids), block)]
            begins = np.cumsum([0, *map(len, blocks)])[:-1].tolist()
            row = [part, number, start, len(ids), doc_ids, sizes, begins, b"".join(blocks)]
            made = pa.RecordBatch.from_arrays([pa.array([x], t) for x, t in zip(row, kinds, strict=True)], names=names)
            held, doc_ids, sizes, number, start = [], [], [], number + 1, start + len(ids)
            return made

        names = ["part", "number", "start", "n", "doc_ids", "sizes", "block_starts", "payload"]
        kinds = [pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.list_(pa.int64()), pa.list_(pa.int64()), pa.list_(pa.int64()), pa.binary()]
        for b in batches:
            for at in range(0, b.num_rows, 1000):
                texts = text_bytes(b.column(1).slice(at, 1000))
                for x, y in runs_of(list(map(len, texts)), 1_000_000):
                    ids, n = encoder.encode(texts[x:y], end_id)
                    held.append(ids)
                    doc_ids += b.column(0).slice(at + x, y - x).to_pylist()
                    sizes += n.tolist()
                    if sum(map(len, held)) >= CONTAINER:
                        yield container()
        if held:
            yield container()
        give_back()

    dealt.mapInArrow(packed, _CONTAINER_SCHEMA).write.parquet(f"{path}/containers")
    sizes = spark.read.schema(_CONTAINER_SCHEMA).parquet(f"{path}/containers").groupBy("part").agg(F.sum("n").alias("n"))
    upto = F.sum("n").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, 0))  # one row for each part
    sizes.select("part", (upto - F.col("n")).alias("base")).write.parquet(f"{path}/parts")


_CONTAINER_SCHEMA = "part int, number long, start long, n long, doc_ids array<long>, sizes array<long>, block_starts array<long>, payload binary"


def read(spark, path: str) -> DataFrame:
    """(doc_id, start, n_tokens, ids) of every document in a store; ids are
    little-endian unsigned 32-bit integers. Containers are read by themselves: nothing is shuffled."""
    ship(spark)

    def decoded(batches):
        import pyarrow as pa

        for batch in batches:
            for r in range(batch.num_rows):
                row = {c: batch.column(c)[r].as_py() for c in ("base", "start", "doc_ids", "sizes", "block_starts", "payload")}
                raw = b"".join(unpack(row["payload"], at).astype("<u4").tobytes() for at in row["block_starts"])
                n = np.array(row["sizes"], np.int64)
                ends = np.cumsum(n)
                ids = [raw[4 * (b - k) : 4 * b] for b, k in zip(ends.tolist(), row["sizes"], strict=True)]
                yield pa.RecordBatch.from_arrays(
                    [pa.array(row["doc_ids"], pa.int64()), pa.array(row["base"] + row["start"] + ends - n), pa.array(n), pa.array(ids, pa.binary())], names=["doc_id", "start", "n_tokens", "ids"])
        give_back()

    rows = spark.read.schema(_CONTAINER_SCHEMA).parquet(f"{path}/containers")
    base = spark.read.schema("part int, base long").parquet(f"{path}/parts")
    return rows.join(base, "part").select("base", "start", "doc_ids", "sizes", "block_starts", "payload").mapInArrow(decoded, "doc_id long, start long, n_tokens long, ids binary")


def stored(docs: DataFrame, tokenizer: str = TOKENIZER) -> DataFrame:
    """Write ``docs`` to a store of their own and read it back, ids as crc32."""
    spark = docs.sparkSession
    path = f"{scratch_root(spark)}/tokens-{uuid.uuid4().hex[:12]}"
    write(docs, path, tokenizer)
    return read(spark, path).select("doc_id", "start", "n_tokens", F.crc32("ids").alias("ids_crc32"))


def op7_token_store(spark, sf_dir: str) -> DataFrame:
    return stored(table(spark, sf_dir, "documents").select("doc_id", "text"))


QUERIES = {"op7_token_store": op7_token_store}
