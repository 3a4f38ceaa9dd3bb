"""Token ids in training order as fixed-stride binary shards.

Documents in the order of doc_id form one stream of token ids, an end mark after each document; sequence s is the stream's
s-th run of `length` ids. A keyed Feistel network over the next even power of two, walked until it falls below the number of
sequences, is a permutation of 0..N-1 and gives every sequence its slot in training order without a sort or a table of
random numbers. Slots are dense, so the shard of a slot is known by division: runs of shards are dealt to at most MAX_PARTS
partitions, sorted there, and no sample is needed. All sequences take `length` times 2 bytes, so slot and byte offset follow from
each other and a reader can stop and go on at any slot.

Passes: documents are range-partitioned by doc_id (rows that are equal in all are split as well) and tokenised once, with counts
that start at each partition; the token counts of partitions, one row each, give the partitions' places in the stream; pieces of
documents travel to their slot's shard and are joined there.

Defined cases: null and empty texts give an end mark only; equal rows are written as often as they occur, null ids first;
the last sequence is filled up with end marks and its n_tokens says where the stream ends; an empty table gives no rows;
other columns are ignored.
"""

from __future__ import annotations

import base64
import hashlib
import json

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import materialize, owning, read_table, slices, text_chunks, tidy

TOKENIZER = "/opt/tokenizers/byte_bpe_multi_50k.tiktoken"
# Fixed value: the pattern that cuts texts into pieces for byte-level BPE vocabularies of this family.
PIECES = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"
END = 50_256
LENGTH = 1_024
SHARD_SEQUENCES = 8_192
KEY = 0x5EED
ROUNDS = 6
CHUNK_BYTES = 1 << 20
ROWS_AT_ONCE = 500
#: partitions that shards are dealt to; with more shards than that each partition takes a run of them
MAX_PARTS = 50_000
MAX_VOCABULARY_BYTES = 16 << 20


def read_vocabulary(path: str = TOKENIZER) -> bytes:
    with open(path, "rb") as f:
        data = f.read(MAX_VOCABULARY_BYTES + 1)
    if len(data) > MAX_VOCABULARY_BYTES:
        raise ValueError(f"{path} is larger than {MAX_VOCABULARY_BYTES} bytes")
    return data


def encoder(vocabulary: bytes):
    import tiktoken

    ranks = {base64.b64decode(token): int(rank) for token, rank in map(bytes.split, vocabulary.splitlines())}
    return tiktoken.Encoding("vocabulary", pat_str=PIECES, mergeable_ranks=ranks, special_tokens={})


def feistel(values: np.ndarray, size: int, key: int = KEY, inverse: bool = False) -> np.ndarray:
    """A permutation of range(size): a balanced network on an even number of bits, walked until it lands below size."""
    half = max(1, (max(size - 1, 1).bit_length() + 1) // 2)
    mask = np.uint64((1 << half) - 1)
    shift = np.uint64(half)
    keys = [np.uint64(int.from_bytes(hashlib.sha256(f"{key}:{r}".encode()).digest()[:8], "little")) for r in range(ROUNDS)]

    def scramble(x: np.ndarray, k: np.uint64) -> np.ndarray:
        x = (x ^ k) * np.uint64(0x9E3779B97F4A7C15)
        x = (x ^ (x >> np.uint64(29))) * np.uint64(0xBF58476D1CE4E5B9)
        return (x ^ (x >> np.uint64(32))) & mask

    def once(x: np.ndarray) -> np.ndarray:
        left, right = x >> shift, x & mask
        for k in reversed(keys) if inverse else keys:
            if inverse:
                left, right = right ^ scramble(left, k), left
            else:
                left, right = right, left ^ scramble(right, k)
        return (left << shift) | right

    with np.errstate(over="ignore"):
        out = once(np.asarray(values, np.uint64))
        while (far := out >= np.uint64(size)).any():
            out[far] = once(out[far])
    return out.astype(np.int64)


def tokenized(docs: DataFrame, vocabulary: bytes) -> DataFrame:
    """part, start (within the part), doc_id, n_tokens, ids (little-endian, two bytes each, end mark included)."""
    shared = docs.sparkSession.sparkContext.broadcast(vocabulary)

    def encode(batches):
        text_encoder, start, part = encoder(shared.value), 0, TaskContext.get().partitionId()
        for chunk in text_chunks(batches, CHUNK_BYTES):
            ids = [np.array([*text_encoder.encode_ordinary(t or ""), END], "<u2").tobytes() for t in chunk.column(1).to_pylist()]
            sizes = np.array([len(x) // 2 for x in ids], np.int64)
            starts = start + np.concatenate([[0], np.cumsum(sizes)[:-1]])
            start += int(sizes.sum())
            yield pa.RecordBatch.from_arrays(
                [pa.array(np.full(len(ids), part, np.int32)), pa.array(starts.astype(np.int64)), chunk.column(0), pa.array(sizes), pa.array(ids, pa.binary())],
                names=["part", "start", "doc_id", "n_tokens", "ids"],
            )

    # the last key splits rows that are equal in id and text, whose order does not matter
    ordered = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), "text", F.xxhash64("text").alias("tie"), F.monotonically_increasing_id().alias("nth"))
    ordered = ordered.repartitionByRange("doc_id", "tie", "nth").sortWithinPartitions("doc_id", "tie", "text").select("doc_id", "text")
    return ordered.mapInArrow(tidy(encode), "part int, start bigint, doc_id bigint, n_tokens bigint, ids binary")


@owning
def token_sequences(
    docs: DataFrame, length: int = LENGTH, shard_sequences: int = SHARD_SEQUENCES, key: int = KEY, tokenizer: str = TOKENIZER
) -> DataFrame:
    """Rows by shard and slot: slot, shard, byte_offset, sequence, n_tokens, parts (doc_id, begin, length), tokens."""
    tokens = materialize(tokenized(docs, read_vocabulary(tokenizer)), "tokens")
    ends = {r["part"]: r["n"] for r in tokens.groupBy("part").agg(F.sum("n_tokens").alias("n")).collect()}
    base, total = {}, 0
    for part in sorted(ends):
        base[part] = total
        total += ends[part]
    n_sequences = -(-total // length)
    shards = max(1, -(-n_sequences // shard_sequences))
    parts = min(shards, MAX_PARTS)

    def pieces(batches):
        for batch in slices(batches, ROWS_AT_ONCE):
            part, start, doc, size, ids = (c.to_pylist() for c in batch.columns)
            rows = []
            for p, s, d, n, data in zip(part, start, doc, size, ids, strict=True):
                place, at = base[p] + s, 0
                while at < n:
                    sequence, begin = divmod(place + at, length)
                    step = min(n - at, length - begin)
                    rows.append((sequence, begin, d, data[2 * at : 2 * (at + step)]))
                    at += step
            columns = list(zip(*rows, strict=True)) or [[], [], [], []]
            sequence = np.array(columns[0], np.int64)
            slot = feistel(sequence, n_sequences, key) if len(sequence) else sequence
            yield pa.RecordBatch.from_arrays(
                [pa.array((slot // shard_sequences * parts // shards).astype(np.int32)), pa.array(slot), pa.array(sequence), pa.array(columns[1], pa.int32()),
                 pa.array(columns[2], pa.int64()), pa.array(columns[3], pa.binary())],
                names=["part", "slot", "sequence", "begin", "doc_id", "piece"],
            )

    def joined(batches):
        held: list[dict] = []
        for batch in slices(batches, ROWS_AT_ONCE):
            done = []
            for row in batch.to_pylist():
                if held and held[0]["slot"] != row["slot"]:
                    done.append(sequence_row(held, length, shard_sequences))
                    held = []
                held.append(row)
            if done:
                yield pa.RecordBatch.from_pylist(done, schema=SEQUENCE_ARROW)
        if held:
            yield pa.RecordBatch.from_pylist([sequence_row(held, length, shard_sequences)], schema=SEQUENCE_ARROW)

    cut = tokens.mapInArrow(tidy(pieces), "part int, slot bigint, sequence bigint, begin int, doc_id bigint, piece binary")
    dealt = cut.repartitionById(parts, F.col("part")).sortWithinPartitions("slot", "begin")
    return dealt.mapInArrow(tidy(joined), SEQUENCE_SCHEMA)


SEQUENCE_SCHEMA = (
    "slot bigint, shard int, byte_offset bigint, sequence bigint, n_tokens int, "
    "parts array<struct<doc_id:bigint,begin:int,length:int>>, tokens binary"
)
SEQUENCE_ARROW = pa.schema(
    [
        ("slot", pa.int64()),
        ("shard", pa.int32()),
        ("byte_offset", pa.int64()),
        ("sequence", pa.int64()),
        ("n_tokens", pa.int32()),
        ("parts", pa.list_(pa.struct([("doc_id", pa.int64()), ("begin", pa.int32()), ("length", pa.int32())]))),
        ("tokens", pa.binary()),
    ]
)


def sequence_row(held: list[dict], length: int, shard_sequences: int) -> dict:
    data = b"".join(r["piece"] for r in held)
    n = len(data) // 2
    return {
        "slot": held[0]["slot"],
        "shard": held[0]["slot"] // shard_sequences,
        "byte_offset": held[0]["slot"] % shard_sequences * length * 2,
        "sequence": held[0]["sequence"],
        "n_tokens": n,
        "parts": [{"doc_id": r["doc_id"], "begin": r["begin"], "length": len(r["piece"]) // 2} for r in held],
        "tokens": data + np.full(length - n, END, "<u2").tobytes(),
    }


_MANIFEST = pa.schema([("shard", pa.int32()), ("file", pa.string()), ("n_sequences", pa.int64()), ("bytes", pa.int64()), ("sha256", pa.string())])


def write_shards(sequences: DataFrame, folder: str) -> DataFrame:
    """Write each shard to folder (any address that pyarrow.fs knows and all executors reach) and return the manifest.

    Rows are dealt by shard here, however they come, and one shard at a time is held in memory. Its digest is known before
    anything is written: a shard stays as it is if its note (a small file beside it, written last) has the same digest and the
    file has the right size, so a run that broke off goes on with what is missing, and data or keys that changed are written
    anew. Files are written under another name and moved when complete. Shards of an earlier, longer run are not in the manifest.
    """

    def write(batches):
        from pyarrow import fs

        store, root = fs.FileSystem.from_uri(folder)
        store.create_dir(root, recursive=True)
        attempt = TaskContext.get().taskAttemptId()

        def put(name: str, data: bytes) -> None:
            with store.open_output_stream(f"{root}/.{name}.{attempt}") as out:
                out.write(data)
            store.move(f"{root}/.{name}.{attempt}", f"{root}/{name}")

        def finish(shard: int, held: list[bytes]) -> dict:
            data, name = b"".join(held), f"shard-{shard:08d}"
            entry = {"shard": shard, "file": f"{root}/{name}.bin", "n_sequences": len(held), "bytes": len(data), "sha256": hashlib.sha256(data).hexdigest()}
            there, noted = store.get_file_info([f"{root}/{name}.bin", f"{root}/{name}.json"])
            if noted.is_file:
                with store.open_input_stream(noted.path) as f:
                    said = f.read().decode(errors="replace")
                if there.is_file and there.size == len(data) and said == json.dumps(entry):
                    return entry
                store.delete_file(noted.path)
            put(f"{name}.bin", data)
            put(f"{name}.json", json.dumps(entry).encode())
            return entry

        shard, held, done = None, [], []
        for batch in slices(batches, ROWS_AT_ONCE):
            for number, tokens in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                if number != shard:
                    if held:
                        done.append(finish(shard, held))
                    shard, held = number, []
                held.append(tokens)
        if held:
            done.append(finish(shard, held))
        yield pa.RecordBatch.from_pylist(done, schema=_MANIFEST)

    dealt = sequences.select("shard", "slot", "tokens").repartition("shard").sortWithinPartitions("shard", "slot")
    return dealt.select("shard", "tokens").mapInArrow(tidy(write), "shard int, file string, n_sequences bigint, bytes bigint, sha256 string")


def read_slots(folder: str, first: int, count: int, length: int = LENGTH, shard_sequences: int = SHARD_SEQUENCES):
    """Token ids of the slots from first on, for a reader that starts or goes on anywhere; each shard is opened once."""
    from pyarrow import fs

    store, root = fs.FileSystem.from_uri(folder)
    stride = length * 2
    while count > 0:
        shard, place = divmod(first, shard_sequences)
        here = min(count, shard_sequences - place)
        with store.open_input_file(f"{root}/shard-{shard:08d}.bin") as f:
            f.seek(place * stride)
            for _ in range(here):
                yield np.frombuffer(f.read(stride), "<u2")
        first, count = first + here, count - here


@owning
def op1_token_output(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_sequences(read_table(spark, sf_dir, "documents"))
