"""Counts of 64-bit keys over all documents, answered chunk by chunk.

Documents are packed as they are read into chunks of some megabytes, compressed and written once to the shared
folder, so a chunk never changes when a task is run again, and no value of a column can crowd one.  A chunk sends its
distinct keys, sorted, with its own counts, to shards that are ranges of the key; a shard sums what it gets and answers each chunk, in the
order of the chunk's keys.  So a key found in a third of all documents is one entry for each chunk, no
document is joined with a key, and keys and counts travel as sorted, difference-coded, compressed arrays.

Chunks and shards both grow with the input, so that messages from every chunk to every shard would grow
with its square.  Beyond ``FAN`` chunks a message goes through a node instead: a node stands for a range of
about the square root of all shards and for about as many chunks, adds up what its chunks send, asks each of
its shards once, and deals the answers out again.  Messages then grow with the power 1.5 of the input, at
some hundreds of keys each for any input that a cluster holds, and no task gets more than the square root of
all chunks.  Counts are 64-bit throughout.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame, functions as F

from . import kernel as K

U = np.uint64
REQUEST = "shard long, chunk long, n long, keys binary, counts binary"
REPLY = "chunk long, shard long, counts binary"
FAN = 256


def _squeeze(a: np.ndarray) -> bytes:
    """Byte planes, compressed."""
    return zstandard.ZstdCompressor(level=1).compress(np.ascontiguousarray(a.view(np.uint8).reshape(len(a), -1).T).tobytes())


def _expand(raw: bytes, n: int, kind) -> np.ndarray:
    planes = np.frombuffer(zstandard.ZstdDecompressor().decompress(raw), np.uint8).reshape(np.dtype(kind).itemsize, n)
    return np.ascontiguousarray(planes.T).view(kind)[:, 0] if n else np.zeros(0, kind)


def pack_keys(keys: np.ndarray) -> bytes:
    return _squeeze(np.diff(keys, prepend=U(0)))


def unpack_keys(raw: bytes, n: int) -> np.ndarray:
    return np.cumsum(_expand(raw, n, np.uint64), dtype=np.uint64)


def pack_counts(counts: np.ndarray) -> bytes:
    """A byte for each number (of an array of any shape), 255 for a large one, and the large ones as 64 bits, in order."""
    counts = counts.astype(np.int64, copy=False)
    return zstandard.ZstdCompressor(level=1).compress(np.minimum(counts, 255).astype(np.uint8).tobytes() + counts[counts >= 255].tobytes())


def unpack_small(raw: bytes, n: int, rows: int = 1) -> tuple[np.ndarray, np.ndarray]:
    """(rows, n) bytes and the large numbers behind the bytes of 255, in order."""
    raw = zstandard.ZstdDecompressor().decompress(raw)
    return np.frombuffer(raw, np.uint8, rows * n).reshape(rows, n), np.frombuffer(raw[rows * n :], np.int64)


def unpack_counts(raw: bytes, n: int, rows: int = 1) -> np.ndarray:
    small, big = unpack_small(raw, n, rows)
    out = small.astype(np.int64)
    out[small == 255] = big
    return out if rows > 1 else out[0]


@dataclass(frozen=True)
class Plan:
    """How many chunks, the key bits by which chunks deal to shards or nodes, the bits that nodes add, the chunks of a node."""

    chunks: int
    bits: int
    more: int = 0
    group: int = 0

    @property
    def all_bits(self) -> int:
        return self.bits + self.more


def plan(chunks: int, fan: int = FAN) -> Plan:
    bits = max(1, (chunks - 1).bit_length())
    return Plan(chunks, bits) if chunks <= fan else Plan(chunks, (bits + 1) // 2, bits // 2, 1 << (bits + 1) // 2)


CHUNK = "chunk long, size long, body binary"


def _pack(chunk_bytes: int):
    def run(batches):
        first, nth, held, size = TaskContext.get().partitionId() << 32, 0, [], 0

        def flush():
            sink = pa.BufferOutputStream()
            with pa.ipc.new_stream(sink, held[0].schema, options=pa.ipc.IpcWriteOptions(compression=pa.Codec("zstd", compression_level=6))) as w:
                for h in held:
                    w.write_batch(h)
            return pa.record_batch([pa.array([first + nth]), pa.array([size], pa.int64()), pa.array([sink.getvalue().to_pybytes()], pa.binary())], ["chunk", "size", "body"])

        for b in batches:
            ends = np.cumsum(pc.fill_null(pc.binary_length(b.column("text")), 0).to_numpy(zero_copy_only=False).astype(np.int64))
            lo = 0
            while lo < b.num_rows:
                done = int(ends[lo - 1]) if lo else 0
                hi = min(b.num_rows, int(np.searchsorted(ends, done + chunk_bytes - size, "left")) + 1)
                held.append(b.slice(lo, hi - lo))
                size += int(ends[hi - 1]) - done
                lo = hi
                if size >= chunk_bytes:
                    yield flush()
                    nth, held, size = nth + 1, [], 0
        if held:
            yield flush()

    return run


def unpack(body: pa.Scalar) -> pa.Table:
    return pa.ipc.open_stream(body.as_buffer()).read_all()


def chunked(docs: DataFrame, chunk_bytes: int = 20 << 20, fan: int = FAN) -> tuple[DataFrame, Plan, int]:
    """Chunks of rows of ``docs`` (with a column text), the plan, and the bytes of all texts."""
    chunks = K.materialise(docs.mapInArrow(_pack(chunk_bytes), CHUNK))
    n, size = chunks.agg(F.count(F.lit(1)), F.coalesce(F.sum("size"), F.lit(0))).first()
    return chunks, plan(max(2, n), fan), int(size)


def ask(chunks: DataFrame, request_of: Callable[[int, pa.Table], pa.Table]) -> DataFrame:
    """What every chunk sends: no shuffle."""

    def run(batches):
        for b in batches:
            for chunk, body in zip(b.column(0).to_pylist(), b.column(1), strict=True):
                yield from request_of(chunk, unpack(body)).to_batches()

    return chunks.select("chunk", "body").mapInArrow(run, REQUEST)


def request(chunk: int, keys: np.ndarray, counts: np.ndarray, bits: int, family: int = 0, skip: int = 0) -> pa.Table:
    """Rows for the shards of a family of keys; ``keys`` ascend, are distinct and share their first ``skip`` bits."""
    first = int(keys[0] >> U(64 - skip)) << bits if skip and len(keys) else 0
    edge = np.searchsorted(keys >> U(64 - bits - skip), np.arange(first, first + (1 << bits) + 1, dtype=np.uint64))
    some = np.flatnonzero(np.diff(edge))
    return pa.table({
        "shard": pa.array(some + first + (family << bits + skip), pa.int64()), "chunk": pa.array(np.full(len(some), chunk), pa.int64()), "n": pa.array(np.diff(edge)[some], pa.int64()),
        "keys": pa.array([pack_keys(keys[edge[s] : edge[s + 1]]) for s in some], pa.binary()), "counts": pa.array([pack_counts(counts[edge[s] : edge[s + 1]]) for s in some], pa.binary()),
    })


def gather(t: pa.Table) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Of the messages of a shard or node: distinct keys, their totals, for each key sent its place among them, and the messages' edges."""
    n = t.column("n").to_pylist()
    keys = np.concatenate([unpack_keys(k.as_py(), m) for k, m in zip(t.column("keys"), n, strict=True)])
    counts = np.concatenate([unpack_counts(c.as_py(), m) for c, m in zip(t.column("counts"), n, strict=True)])
    order = np.argsort(keys, kind="stable")
    keys = keys[order]
    first = np.concatenate([[True], keys[1:] != keys[:-1]])
    head = np.flatnonzero(first)
    place = np.empty(len(keys), np.int32)
    place[order] = np.cumsum(first, dtype=np.int32) - 1
    return keys[head], np.add.reduceat(counts[order], head), place, np.concatenate([[0], np.cumsum(n)])


Values = Callable[[int, np.ndarray, np.ndarray], tuple[np.ndarray | None, list[tuple[int, bytes]]]]


def answer(values: Values, all_bits: int = 62) -> Callable[[pa.Table], pa.Table]:
    """For applyInArrow on shards.

    ``values`` gets family, keys and totals, and gives the numbers that a key is answered with ((rows, keys), or None for no
    answers) and what else the shard reports: (a negative number in place of the chunk, bytes).
    """

    def run(t: pa.Table) -> pa.Table:
        shard, chunk = t.column("shard")[0].as_py(), t.column("chunk").to_pylist()
        keys, total, place, edge = gather(t)
        numbers, out = values(shard >> all_bits, keys, total)
        out = list(out)
        if numbers is not None:
            out += [(c, pack_counts(numbers[:, place[edge[i] : edge[i + 1]]])) for i, c in enumerate(chunk)]
        return pa.table({"chunk": pa.array([c for c, _ in out], pa.int64()), "shard": pa.array([shard] * len(out), pa.int64()), "counts": pa.array([b for _, b in out], pa.binary())})

    return run


def totals_only(family: int, keys: np.ndarray, total: np.ndarray):
    return total[None], []


def serve(requests: DataFrame, p: Plan, values: Values, rows: tuple[int, ...] = (1,)) -> DataFrame:
    """Replies to the chunks' requests, by ``p.bits``, with the shards' reports.  ``rows``: numbers for each key, by family (0: no answers)."""
    run = answer(values, p.all_bits)
    if not p.more:
        return requests.groupBy("shard").applyInArrow(run, REPLY)
    bits, more = p.bits, p.more
    sent = K.materialise(requests.withColumn("part", F.pmod(F.xxhash64("chunk"), F.lit(-(-p.chunks // p.group)))))

    def add(t: pa.Table) -> pa.Table:
        keys, total, _, _ = gather(t)
        out = request(t.column("part")[0].as_py(), keys, total, more, 0, bits)
        family = t.column("shard")[0].as_py() >> bits
        return out.set_column(0, "shard", pa.array(out.column("shard").to_numpy() + (family << p.all_bits), pa.int64()))

    replies = K.materialise(sent.groupBy("shard", "part").applyInArrow(add, REQUEST).groupBy("shard").applyInArrow(run, REPLY))

    def deal(asked: pa.Table, got: pa.Table) -> pa.Table:
        if not asked.num_rows or not got.num_rows:
            return pa.table({"chunk": pa.array([], pa.int64()), "shard": pa.array([], pa.int64()), "counts": pa.array([], pa.binary())})
        node, chunk = asked.column("shard")[0].as_py(), asked.column("chunk").to_pylist()
        keys, _, place, edge = gather(asked)
        fine = keys >> U(64 - p.all_bits) | U(node >> bits << p.all_bits)
        height = rows[node >> bits]
        numbers = np.zeros((height, len(keys)), np.int64)
        for s, raw in zip(got.column("shard").to_pylist(), got.column("counts"), strict=True):
            a, z = np.searchsorted(fine, [s, s + 1])
            numbers[:, a:z] = unpack_counts(raw.as_py(), int(z - a), height)
        return pa.table({"chunk": pa.array(chunk, pa.int64()), "shard": pa.array([node] * len(chunk), pa.int64()), "counts": pa.array([pack_counts(numbers[:, place[edge[i] : edge[i + 1]]]) for i in range(len(chunk))], pa.binary())})

    back = replies.where("chunk >= 0").select(F.shiftright("shard", more).alias("shard"), F.col("chunk").alias("part"), F.col("shard").alias("fine"), "counts")
    dealt = sent.groupBy("shard", "part").cogroup(back.groupBy("shard", "part")).applyInArrow(lambda a, b: deal(a, b.select(["fine", "counts"]).rename_columns(["shard", "counts"])), REPLY)
    return dealt.unionByName(replies.where("chunk < 0"))


def answered(replies: pa.Table, keys: np.ndarray, bits: int, family: int = 0) -> np.ndarray:
    """The counts of a chunk's keys from its replies."""
    edge = np.searchsorted(keys >> U(64 - bits), np.arange((1 << bits) + 1, dtype=np.uint64))
    out = np.zeros(len(keys), np.int64)
    for s, raw in zip(replies.column("shard").to_pylist(), replies.column("counts"), strict=True):
        if s >> bits == family:
            s &= (1 << bits) - 1
            out[edge[s] : edge[s + 1]] = unpack_counts(raw.as_py(), int(edge[s + 1] - edge[s]))
    return out


def text_slices(t: pa.Table, name: str = "text") -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    """(first row, bytes, offsets) over a grouped table's texts."""
    column = t.column(name)
    lo = 0
    for c in column.chunks if isinstance(column, pa.ChunkedArray) else [column]:
        for a, _, data, offs in K.slices(c):
            yield lo + a, data, offs
        lo += len(c)
