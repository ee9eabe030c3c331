"""Block indexes: lists cut into blocks of coded numbers, each with a header that can be read alone.

Rows of (shard, term_id, chunk, doc_id, tf) are partitioned by list and chunk, sorted, and coded in one streaming pass over
Arrow batches, so that no list is ever held whole. Numbers are local to their shard and count from 1; a shard is a slice of
SHARD_DOCS numbers of the order.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from strandex.functions.bits import placed_tokens, tokens
from strandex.functions.coders import CODERS
from strandex.functions.coders.bytewise import decode_bytes, encode_bytes
from strandex.operators.gaps import CHUNK

SHARD_DOCS = 1 << 20
BLOCK = 128
#: Postings that a task deals, or gathers from whole buckets, as one array, about; and numbers that are coded at once, about.
PIECE, GROUP = 1 << 19, 1 << 17
#: Bytes of a block's header on top of its payload; a parameter of the measures.
HEADER_BYTES = 16
SCHEMA = "shard int, term_id int, block_no long, base long, first_doc long, last_doc long, n_tokens int, n_docs long, max_tf int, codec string, doc_payload binary, tf_payload binary"
HEADER = ["shard", "term_id", "block_no", "base", "first_doc", "last_doc", "n_tokens", "n_docs", "max_tf", "codec"]


def block_cuts(docs: np.ndarray, base: int, least_run: int, size: int, unit: str) -> np.ndarray:
    """Where blocks end, as places in docs: every `size` tokens, a run of least_run or more counting once, or every `size`
    numbers."""
    if unit == "docs" or not least_run:
        return np.append(np.arange(size, len(docs), size), len(docs))
    is_run, value = tokens(np.diff(docs, prepend=base), least_run)
    ends = np.cumsum(np.where(is_run, value, 1))
    return np.append(ends[size - 1 : -1 : size], ends[-1])


class _Sink:
    def __init__(self, codec: str, size: int, unit: str, with_tf: bool):
        self.coder, self.size, self.unit, self.with_tf = CODERS[codec], size, unit, with_tf
        self.clear()

    def clear(self):
        self.rows: list[tuple] = []

    def add(self, shard: int, term: int, chunk: int, docs: np.ndarray, tf: np.ndarray):
        base, start = chunk * CHUNK, 0
        least = self.coder.least_run if self.unit == "tokens" else 0
        for k, stop in enumerate(block_cuts(docs, base, least, self.size, self.unit).tolist()):
            part = docs[start:stop]
            n_tokens = len(part)
            if self.coder.least_run:
                n_tokens = len(tokens(np.diff(part, prepend=base), self.coder.least_run)[0])
            payload = self.coder.encode(part, base)
            freq = encode_bytes(tf[start:stop] - 1) if self.with_tf else None
            self.rows.append((shard, term, (chunk << 32) + k, base, int(part[0]), int(part[-1]), n_tokens, len(part), int(tf[start:stop].max()), self.coder.name, payload, freq))
            base, start = int(part[-1]), stop

    def batch(self) -> pa.RecordBatch:
        kinds = [pa.int32(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.int64(), pa.int32(), pa.string(), pa.binary(), pa.binary()]
        cols = list(zip(*self.rows)) or [()] * len(kinds)
        out = pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds)], [*HEADER, "doc_payload", "tf_payload"])
        self.clear()
        return out


def _lists(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple | None]:
    """(shard, term, chunk, numbers, frequencies) of the lists of a chunk, from sorted batches; None where a batch is done."""
    held: list[np.ndarray] | None = None
    for batch in batches:
        cols = [c.to_numpy(zero_copy_only=False) for c in batch.columns]
        if held is not None:
            cols = [np.concatenate((h, c)) for h, c in zip(held, cols)]
        if not len(cols[0]):
            continue
        same = (np.diff(cols[0]) == 0) & (np.diff(cols[1]) == 0) & (np.diff(cols[2]) == 0)
        cut = np.flatnonzero(~same) + 1
        for a, b in zip([0, *cut[:-1].tolist()], cut.tolist()):
            yield int(cols[0][a]), int(cols[1][a]), int(cols[2][a]), cols[3][a:b], cols[4][a:b]
        held = [c[cut[-1] if len(cut) else 0 :] for c in cols]  # the last list may go on: at most a chunk
        yield None
    if held is not None and len(held[0]):
        yield int(held[0][0]), int(held[1][0]), int(held[2][0]), held[3], held[4]


def _encoder(codecs: tuple[str, ...], size: int, unit: str, with_tf: bool):
    def run(batches: Iterator[pa.RecordBatch]):
        sinks = [_Sink(codec, size, unit, with_tf) for codec in codecs]
        for part in _lists(batches):
            for sink in sinks:
                if part is None:
                    yield sink.batch()
                else:
                    sink.add(*part)
        for sink in sinks:
            yield sink.batch()

    return run


def _dealt(buckets: int, shard_docs: int):
    """Postings as sorted arrays, dealt by list and chunk: (bucket, lists, counts, docs). A list's key holds its term's number below that of its
    cell, which are the chunks of all shards in turn; docs are differences of numbers inside their chunk."""
    per = -(-shard_docs // CHUNK)

    def run(batches: Iterator[pa.RecordBatch]):
        for batch in _pieces(batches, PIECE):
            term, doc = (c.to_numpy() for c in batch.columns)
            shard, d = (doc - 1) // shard_docs, (doc - 1) % shard_docs
            named = pa.array((shard * per + d // CHUNK) << 32 | term).dictionary_encode()
            lists, code = named.dictionary.to_numpy(), named.indices.to_numpy()
            bucket = ((lists & 0xFFFFFFFF) * 40503 + (lists >> 32) * 2654435761) % (1 << 32) * buckets >> 32
            order = np.lexsort((lists, bucket))
            rank = np.empty(len(order), np.int64)
            rank[order] = np.arange(len(order))
            key = np.sort(rank[code] << 32 | (d % CHUNK + 1))
            count = np.bincount(key >> 32, minlength=len(lists))
            lists, bucket, stop, key = lists[order], bucket[order], np.cumsum(count), (key & 0xFFFFFFFF).astype(np.int32)
            cut = np.append(np.flatnonzero(np.diff(bucket, prepend=-1)), len(lists)).tolist()
            rows = [(int(bucket[a]), lists[a:b].tobytes(), count[a:b].astype(np.int32).tobytes(), np.diff(key[stop[a] - count[a] : stop[b - 1]], prepend=np.int32(0)).tobytes()) for a, b in zip(cut, cut[1:])]
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), (pa.int32(), pa.binary(), pa.binary(), pa.binary()))], ["bucket", "lists", "counts", "docs"])

    return run


def _pieces(batches: Iterator[pa.RecordBatch], size: int) -> Iterator[pa.RecordBatch]:
    """The rows of batches in pieces of about `size` rows."""
    held, n = [], 0
    for batch in batches:
        held, n = [*held, batch], n + batch.num_rows
        if n >= size:
            yield pa.concat_batches(held)
            held, n = [], 0
    if n:
        yield pa.concat_batches(held)


def _whole_buckets(batches: Iterator[pa.RecordBatch], size: int) -> Iterator[list[list[bytes]]]:
    """Arrays of whole buckets, about `size` numbers at a time, from what _dealt gives, sorted by bucket."""
    held, n, last = [], 0, None
    for batch in batches:
        for bucket, *arrays in zip(*(c.to_pylist() for c in batch.columns)):
            if bucket != last and n >= size:
                yield held
                held, n = [], 0
            last, n = bucket, n + len(arrays[2]) // 4
            held.append(arrays)
    if held:
        yield held


def _merged(held: list[list[bytes]], per: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Numbers, lengths and bases of the lists whose parts are held."""
    lists, place = np.unique(np.concatenate([np.frombuffer(x[0], np.int64) for x in held]), return_inverse=True)
    counts = np.concatenate([np.frombuffer(x[1], np.int32) for x in held])
    docs = np.concatenate([np.cumsum(np.frombuffer(x[2], np.int32), dtype=np.int64) for x in held])
    key = np.sort(np.repeat(place, counts) << 32 | docs)
    ns = np.bincount(place, counts, len(lists)).astype(np.int64)
    bases = (lists >> 32) % per * CHUNK
    return (key & 0xFFFFFFFF) + np.repeat(bases, ns), ns, bases


def many_cuts(docs: np.ndarray, ns: np.ndarray, bases: np.ndarray, least_run: int, size: int) -> np.ndarray:
    """Where blocks begin: block_cuts() by tokens of many lists, of ns numbers each."""
    heads = np.cumsum(ns) - ns
    place, first = np.arange(len(docs)), heads
    if least_run:
        gaps = np.diff(docs, prepend=0)
        gaps[heads] = docs[heads] - bases
        place = placed_tokens(gaps, least_run, heads)[0]
        first = np.searchsorted(place, heads)
    return place[(np.arange(len(place)) - np.repeat(first, np.diff(np.append(first, len(place))))) % size == 0]


def _sizer(codecs: tuple[str, ...], size: int, shard_docs: int):
    def run(batches: Iterator[pa.RecordBatch]):
        total = {codec: np.zeros(3, np.int64) for codec in codecs}
        for held in _whole_buckets(batches, PIECE):
            docs, ns, bases = _merged(held, -(-shard_docs // CHUNK))
            heads = np.cumsum(ns) - ns
            cuts: dict[int, np.ndarray] = {}
            for codec in codecs:
                coder = CODERS[codec]
                if coder.least_run not in cuts:
                    cuts[coder.least_run] = many_cuts(docs, ns, bases, coder.least_run, size)
                cut = cuts[coder.least_run]
                base = docs[cut - 1]
                base[np.searchsorted(cut, heads)] = bases
                # Blocks are coded in groups, so that what a coder holds beside them stays small.
                group = np.append(np.flatnonzero(np.diff(cut // GROUP, prepend=-1)), len(cut)).tolist()
                stops = np.append(cut[1:], len(docs))
                for a, b in zip(group, group[1:]):
                    data, _ = coder.encode_many(docs[cut[a] : stops[b - 1]], stops[a:b] - cut[a:b], base[a:b])
                    total[codec] += [len(data), int(stops[b - 1] - cut[a]), b - a]
        found = [(codec, *t.tolist()) for codec, t in total.items() if t[2]]
        cols = list(zip(*found)) or [()] * 4
        yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, (pa.string(), pa.int64(), pa.int64(), pa.int64()))], ["codec", "bytes", "docids", "blocks"])

    return run


def _sorted_lists(postings: DataFrame, shard_docs: int) -> DataFrame:
    """(shard, term_id, chunk, d, tf), dealt by list and chunk and sorted."""
    rows = postings.select(
        F.floor((F.col("doc_id") - 1) / shard_docs).cast("int").alias("shard"), F.col("term_id").cast("int").alias("term_id"),
        F.col("doc_id").cast("long").alias("d"), F.col("tf").cast("int").alias("tf"),
    )
    rows = rows.withColumn("d", F.col("d") - F.col("shard").cast("long") * shard_docs).withColumn("chunk", F.floor((F.col("d") - 1) / CHUNK).cast("int"))
    # Tasks are dealt by number: coding costs time, not bytes, and small partitions joined by size would run one after the other.
    return rows.repartition(tasks(rows.sparkSession), "shard", "term_id", "chunk").sortWithinPartitions("shard", "term_id", "chunk", "d").select("shard", "term_id", "chunk", "d", "tf")


def encode_index(postings: DataFrame, codec: str | tuple[str, ...], size: int = BLOCK, unit: str = "tokens", with_tf: bool = True, shard_docs: int = SHARD_DOCS) -> DataFrame:
    """Block rows of postings (term_id, doc_id from 1, tf). Several coders: the blocks of each, from lists that are moved and sorted once."""
    codecs = (codec,) if isinstance(codec, str) else tuple(codec)
    if not set(codecs) <= set(CODERS) or unit not in ("tokens", "docs"):
        raise ValueError(f"no coder {codec!r} or unit {unit!r}")
    return _sorted_lists(postings, shard_docs).mapInArrow(_encoder(codecs, size, unit, with_tf), SCHEMA)


def block_sizes(postings: DataFrame, codecs: tuple[str, ...], size: int = BLOCK, shard_docs: int = SHARD_DOCS) -> DataFrame:
    """(codec, bytes, docids, blocks), a row a coder and task: what the blocks of encode_index would take without frequencies.

    Numbers are moved as arrays, by list and chunk, and blocks of many lists are coded at once."""
    n = tasks(postings.sparkSession)
    rows = postings.select(F.col("term_id").cast("long").alias("term_id"), F.col("doc_id").cast("long").alias("doc_id"))
    rows = rows.mapInArrow(_dealt(8 * n, shard_docs), "bucket int, lists binary, counts binary, docs binary")
    rows = rows.repartition(n, "bucket").sortWithinPartitions("bucket")
    return rows.mapInArrow(_sizer(tuple(codecs), size, shard_docs), "codec string, bytes long, docids long, blocks long")


def tasks(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def write_index(index: DataFrame, path: str, mode: str = "errorifexists") -> None:
    """Parquet by shard, sorted so that row groups can be skipped by term and number; payloads are not compressed again."""
    by_list = index.repartition("shard", "term_id").sortWithinPartitions("shard", "term_id", "block_no")
    by_list.write.mode(mode).partitionBy("shard").option("compression", "none").option("parquet.enable.dictionary", "false").parquet(path)


def open_index(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema(SCHEMA).parquet(path)


def headers(index: DataFrame) -> DataFrame:
    """Headers alone: the scan reads no payload."""
    return index.select(*HEADER)


def _columns(batch: pa.RecordBatch) -> Iterator[tuple]:
    """(coder, shard, term, base, n, payloads, tf payloads) of a batch, coder by coder: blocks of one coder are decoded in one
    pass."""
    names = batch.column(batch.schema.get_field_index("codec")).to_pylist()
    get = lambda name: batch.column(batch.schema.get_field_index(name))
    for codec in dict.fromkeys(names):
        at = pa.array([i for i, c in enumerate(names) if c == codec])
        part = lambda name, at=at: get(name).take(at)
        tf = part("tf_payload").to_pylist() if "tf_payload" in batch.schema.names else None
        yield CODERS[codec], *(part(x).to_numpy(zero_copy_only=False) for x in ("shard", "term_id", "base", "n_docs")), part("doc_payload").to_pylist(), tf


def _intervals(batches):
    for batch in batches:
        for coder, shard, term, base, n, data, _ in _columns(batch):
            start, stop = coder.intervals_many(data, n, base)
            # An interval's block: where the running count of numbers has come to.
            block = np.searchsorted(np.cumsum(n), np.cumsum(stop - start + 1))
            yield pa.RecordBatch.from_arrays([pa.array(shard[block], pa.int32()), pa.array(term[block], pa.int32()), pa.array(start, pa.int64()), pa.array(stop, pa.int64())], ["shard", "term_id", "start", "stop"])


def _postings(batches):
    for batch in batches:
        for coder, shard, term, base, n, data, tf in _columns(batch):
            docs = coder.decode_many(data, n, base)
            known = all(f is not None for f in tf)
            freq = decode_bytes(b"".join(tf)) + 1 if known else np.concatenate([decode_bytes(f) + 1 if f is not None else np.ones(k, np.int64) for f, k in zip(tf, n.tolist())])
            yield pa.RecordBatch.from_arrays([pa.array(np.repeat(shard, n), pa.int32()), pa.array(np.repeat(term, n), pa.int32()), pa.array(docs, pa.int64()), pa.array(freq, pa.int32())], ["shard", "term_id", "doc_id", "tf"])


def decode_index(index: DataFrame, mode: str = "explicit", shard_docs: int = SHARD_DOCS) -> DataFrame:
    """explicit: (term_id, doc_id, tf). implicit: (term_id, start, stop), runs as they are stored, nothing written out."""
    base = F.col("shard").cast("long") * shard_docs
    if mode == "implicit":
        cols = index.select("shard", "term_id", "codec", "base", "last_doc", "n_docs", "doc_payload")
        out = cols.mapInArrow(_intervals, "shard int, term_id int, start long, stop long")
        return out.select("term_id", (F.col("start") + base).alias("start"), (F.col("stop") + base).alias("stop"))
    cols = index.select("shard", "term_id", "codec", "base", "last_doc", "n_docs", "doc_payload", "tf_payload")
    out = cols.mapInArrow(_postings, "shard int, term_id int, doc_id long, tf int")
    return out.select("term_id", (F.col("doc_id") + base).alias("doc_id"), "tf")


def exploded(intervals: DataFrame) -> DataFrame:
    """One row a number, for the sink of a query that wants them."""
    keys = [c for c in intervals.columns if c not in ("start", "stop")]
    return intervals.select(*keys, F.explode(F.sequence("start", "stop")).alias("doc_id"))


