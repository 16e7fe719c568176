"""Token ids as length-delimited binary records in shard files, each with an index of offsets beside it.

A shard is a run of records: an 8-byte length, the masked CRC-32C of those 8 bytes, the payload, the masked CRC-32C of the
payload, as common readers of such files expect. A payload is the document's id (8 bytes, signed), a byte that gives the width of an id (2 or 4), and the ids,
little-endian. The index of a shard holds a record's offset, document id and number of ids for each record (3 numbers of
8 bytes), so a reader can fetch any record alone, in any order. Both files appear under their final names when complete;
a task that is run again replaces them with the same bytes. They are written through pyarrow's file systems, so the
folder may be local, or in any store that has an address pyarrow knows.

Null texts are empty, and have the end id alone. Rows without an id come first; they and rows that share an id are all written, ordered by a hash of the text, and if they are many they are dealt over
several shards. Texts are encoded whole, whatever their length. Only doc_id and text are read, whatever other columns are called. An empty table gives no shard.
"""

from __future__ import annotations

import os
import struct
import uuid
import zlib
from collections.abc import Callable, Iterator
from functools import cache

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import pyarrow.fs
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

#: The mask's rotation and addend, and the checksum's reflected polynomial, are fixed values of the record format.
_ROTATE, _ADD, _POLYNOMIAL = 15, 0xA282EAD8, 0x82F63B78
#: Bytes of records that are checked together.
AT_ONCE = 4 << 20
END = 0
#: Distinct pieces that a worker process remembers the ids of.
REMEMBERED = 400_000
#: The pre-tokenizer's pattern for Spark's regular expressions, in which \s alone would mean white space of ASCII only.
_PIECES = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\x{85}\p{Z}\p{L}\p{N}]+|[\s\x{85}\p{Z}]+(?![^\s\x{85}\p{Z}])|[\s\x{85}\p{Z}]+"


def _rule(poly: int) -> np.ndarray:
    """What each byte does to a reflected checksum."""
    x = np.arange(256, dtype=np.uint32)
    for _ in range(8):
        x = (x >> np.uint32(1)) ^ (np.uint32(poly) * (x & np.uint32(1)))
    return x


def _tables(basis: np.ndarray) -> np.ndarray:
    """A linear map of 32 bits, given by its value at each bit, as 4 tables by byte."""
    bits = np.arange(256)[:, None] >> np.arange(8) & 1
    return np.stack([np.bitwise_xor.reduce(np.where(bits == 1, basis[8 * i : 8 * i + 8], np.uint32(0)), 1) for i in range(4)])


def _mapped(tables: np.ndarray, x: np.ndarray) -> np.ndarray:
    return tables[0][x & 255] ^ tables[1][x >> 8 & 255] ^ tables[2][x >> 16 & 255] ^ tables[3][x >> 24]


_BYTE = _rule(_POLYNOMIAL)
_BITS = np.uint32(1) << np.arange(32, dtype=np.uint32)


def _zeros(log2: int) -> list[np.ndarray]:
    """Maps that 1, 2, 4, ... 2 ** log2 zero bytes do to a checksum."""
    basis, out = _BYTE[_BITS & 255] ^ (_BITS >> 8), []
    for _ in range(log2 + 1):
        out.append(_tables(basis))
        basis = _mapped(out[-1], basis)
    return out


#: Bytes that are taken in one after the other; longer messages are cut into such chunks, whose checksums are joined.
_CHUNK_LOG2 = 7
_ZEROS = _zeros(40)


def crc32c(messages: list[bytes]) -> np.ndarray:
    """CRC-32C of each message: all chunks of all messages at once, byte by byte. Leading zero bytes don't change a checksum that starts from 0, so messages are filled up in front."""
    size = 1 << _CHUNK_LOG2
    n = np.fromiter(map(len, messages), np.int64, len(messages))
    chunks = -(-n // size)
    end = np.cumsum(chunks) * size
    data = np.zeros(int(chunks.sum()) * size, np.uint8)
    for m, e in zip(messages, end.tolist(), strict=True):
        data[e - len(m) : e] = np.frombuffer(m, np.uint8)
    columns = np.ascontiguousarray(data.reshape(-1, size).T)
    raw = np.zeros(columns.shape[1], np.uint32)
    for column in columns:
        raw = _BYTE[(raw ^ column) & 255] ^ (raw >> 8)
    state, at = np.zeros(len(messages), np.uint32), end // size - chunks
    for k in range(int(chunks.max(initial=0))):
        some = np.flatnonzero(chunks > k)
        state[some] = _mapped(_ZEROS[_CHUNK_LOG2], state[some]) ^ raw[at[some] + k]
    start = np.full(len(messages), 0xFFFFFFFF, np.uint32)
    for i, tables in enumerate(_ZEROS):
        some = np.flatnonzero(n >> i & 1)
        if len(some):
            start[some] = _mapped(tables, start[some])
    return state ^ start ^ np.uint32(0xFFFFFFFF)


_RULE = _BYTE.tolist()


def crc32c_short(message: bytes) -> int:
    """The same for one short message."""
    c = 0xFFFFFFFF
    for b in message:
        c = _RULE[(c ^ b) & 255] ^ (c >> 8)
    return c ^ 0xFFFFFFFF


def mask(c: int) -> int:
    return (((c >> _ROTATE) | (c << (32 - _ROTATE))) + _ADD) & 0xFFFFFFFF


def masked(data: bytes) -> int:
    return mask(crc32c_short(data) if len(data) < 64 else int(crc32c([data])[0]))


def frames(payloads: list[bytes]) -> list[bytes]:
    """A record for each payload."""
    out = []
    for p, c in zip(payloads, crc32c(payloads).tolist(), strict=True):
        size = struct.pack("<Q", len(p))
        out.append(b"".join((size, struct.pack("<I", masked(size)), p, struct.pack("<I", mask(c)))))
    return out


def frame(payload: bytes) -> bytes:
    return frames([payload])[0]


def unframe(data: bytes | memoryview, at: int = 0) -> tuple[bytes, int]:
    """The payload of the record at an offset, and the next record's offset. ValueError if a checksum differs."""
    size = bytes(data[at : at + 8])
    if len(size) < 8 or struct.unpack("<I", data[at + 8 : at + 12])[0] != masked(size):
        raise ValueError(f"damaged length at {at}")
    n = struct.unpack("<Q", size)[0]
    payload = bytes(data[at + 12 : at + 12 + n])
    if len(payload) < n or struct.unpack("<I", data[at + 12 + n : at + 16 + n])[0] != masked(payload):
        raise ValueError(f"damaged payload at {at}")
    return payload, at + 16 + n


def pack(doc_id: int, ids: bytes, width: int) -> bytes:
    return struct.pack("<qB", doc_id, width) + ids


def unpack(payload: bytes) -> tuple[int, np.ndarray]:
    doc_id, width = struct.unpack_from("<qB", payload)
    return doc_id, np.frombuffer(payload, f"<u{width}", offset=9)


def file_system(path: str) -> tuple[pa.fs.FileSystem, str]:
    return pa.fs.FileSystem.from_uri(path) if "://" in path or path.startswith("file:") else (pa.fs.LocalFileSystem(), path)


def default_tokenizer() -> str:
    from provspark import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


class PieceEncoder:
    """Ids by the tokenizers library, whose model encodes each match of the pre-tokenizer's pattern alone. The matches come as
    lists of strings; equal ones of a batch are encoded once, and a bounded table remembers them for the next batches."""

    def __init__(self, path: str):
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer, pre_tokenizers

        self.whole = Tokenizer.from_file(path)
        self.model = self.whole.model
        self.added = sorted(t.content for t in self.whole.get_added_tokens_decoder().values())
        self.width = 2 if self.whole.get_vocab_size() <= 65536 else 4
        bare = pre_tokenizers.ByteLevel(add_prefix_space=False, use_regex=False)
        self.known: dict[str, bytes] = {}
        # The letter that stands for each byte, as the library's byte-level alphabet has it; every byte occurs in one of these texts.
        self.letters = {ord(c): c for c in map(chr, range(256))}
        for c in map(chr, range(0x800)):
            for raw, letter in zip(c.encode(), bare.pre_tokenize_str(c)[0][0], strict=True):
                self.letters[raw] = letter
        for c in ("\u0800", "\uffff", "\U00010000", "\U000fffff", "\U0010ffff", "\u9000", "\ua000", "\ub000", "\ud000", "\uc000", "\u1000", "\u2000", "\u3000", "\u4000", "\u5000", "\u6000", "\u7000", "\u8000", "\ue000", "\U00040000", "\U00080000"):
            for raw, letter in zip(c.encode(), bare.pre_tokenize_str(c)[0][0], strict=True):
                self.letters[raw] = letter

    def piece(self, piece: str) -> bytes:
        ids = [t.id for t in self.model.tokenize(piece.encode().decode("latin-1").translate(self.letters))]
        return struct.pack(f"<{len(ids)}{'H' if self.width == 2 else 'I'}", *ids)

    def encode_whole(self, text: str) -> bytes:
        """A text that has the words of an added token, which the library finds before all else."""
        return np.array(self.whole.encode(text, add_special_tokens=False).ids, f"<u{self.width}").tobytes()

    def encode(self, lists: pa.ListArray, block: int = 2048) -> Iterator[bytes]:
        """Little-endian ids, width bytes each, of each list of pieces."""
        for at in range(0, len(lists), block):
            some = lists.slice(at, block)
            coded = pc.dictionary_encode(some.flatten())
            distinct, known = coded.dictionary.to_pylist(), self.known
            if len(known) + len(distinct) > REMEMBERED:
                known.clear()
            raw = []
            for p in distinct:
                ids = known.get(p)
                if ids is None:
                    ids = known[p] = self.piece(p)
                raw.append(ids)
            # taken one after the other, the pieces' ids lie side by side
            _, ends, data = pa.array(raw, pa.large_binary()).take(coded.indices).buffers()
            ids = memoryview(data or b"")
            edges = np.frombuffer(ends, np.int64)[np.append(0, np.cumsum(np.asarray(pc.list_value_length(some))))].tolist()
            for lo, hi in zip(edges[:-1], edges[1:], strict=True):
                yield ids[lo:hi].tobytes()


@cache
def piece_encoder(path: str) -> PieceEncoder:
    return PieceEncoder(path)


def _put(fs: pa.fs.FileSystem, path: str, write: Callable[[pa.NativeFile], None]) -> None:
    part = f"{path}.{uuid.uuid4().hex}.part"
    with fs.open_output_stream(part) as out:
        write(out)
    fs.move(part, path)


def write_records(docs: DataFrame, folder: str, tokenizer: str | None = None, shards: int | None = None) -> DataFrame:
    """Encodes every text (null: empty), appends END, and writes the rows in ascending doc_id order over shards. Returns a row for each shard:
    shard, n_docs, n_tokens, n_bytes.

    Rows of a shard are dealt by ranges of doc_id (rows without an id count as the least id); an id with more rows than a shard takes is dealt over several by a hash of the text."""
    spark, path = docs.sparkSession, tokenizer or default_tokenizer()
    fs, there = file_system(folder)
    fs.create_dir(there, recursive=True)
    docs = docs.select(F.coalesce(F.col("doc_id").cast("long"), F.lit(-(2**63))).alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    docs = docs.withColumn("h", F.xxhash64("text"))
    n = shards or max(1, int(spark.conf.get("spark.sql.shuffle.partitions")))
    # Bounds of the shards come from the ids alone, so the texts are read once.
    bounds = sorted(docs.select(F.percentile_approx("doc_id", [i / n for i in range(1, n)], 100 * n).alias("b")).first()["b"] or []) if n > 1 else []
    cuts = sorted(set(bounds))
    shard = F.lit(0)
    if cuts:
        shard = _searched("doc_id", cuts, [sum(b < c for b in bounds) for c in cuts] + [len(bounds)])
        heavy = {c: k for c in cuts if (k := bounds.count(c)) > 1}
        if heavy:
            times = F.coalesce(F.element_at(F.create_map(*(F.lit(x) for c, k in heavy.items() for x in (c, k))), F.col("doc_id")), F.lit(1))
            shard = shard + F.floor((F.shiftrightunsigned("h", 33) / float(1 << 31)) * times)
    dealt = docs.withColumn("shard", shard.cast("int")).repartitionById(len(bounds) + 1, F.col("shard")).sortWithinPartitions("shard", "doc_id", "h", "text")
    special = F.lit(False)
    for content in piece_encoder(path).added:
        special = special | F.col("text").contains(content)
    dealt = dealt.select("shard", "doc_id", F.when(special, F.array().cast("array<string>")).otherwise(F.regexp_extract_all("text", F.lit(_PIECES), F.lit(0))).alias("pieces"), F.when(special, F.col("text")).alias("whole"))

    def work(batches):
        encoder, fs, index, done = piece_encoder(path), file_system(folder)[0], [], None
        out = part = at = tokens = None

        def finish():
            out.close()
            fs.move(part, f"{there}/{done:08d}.rec")
            _put(fs, f"{there}/{done:08d}.idx", lambda f: f.write(np.array(index, "<i8").tobytes()))
            return pa.RecordBatch.from_arrays([pa.array([done], pa.int32()), pa.array([len(index)], pa.int64()), pa.array([tokens], pa.int64()), pa.array([at], pa.int64())], names=["shard", "n_docs", "n_tokens", "n_bytes"])

        for b in batches:
            end = END.to_bytes(encoder.width, "little")
            for at_ in range(0, b.num_rows, 1024):
                some = b.slice(at_, 1024)
                shards_, ids_ = some.column("shard").to_numpy(), some.column("doc_id").to_pylist()
                coded = [(encoder.encode_whole(w) if w is not None else ids) + end for ids, w in zip(encoder.encode(some.column("pieces")), some.column("whole").to_pylist(), strict=True)]
                for s, doc, ids, record in zip(shards_, ids_, coded, frames([pack(d, c, encoder.width) for d, c in zip(ids_, coded, strict=True)]), strict=True):
                    if s != done:
                        if done is not None:
                            yield finish()
                        done, index, at, tokens, part = int(s), [], 0, 0, f"{there}/{s:08d}.{uuid.uuid4().hex}.part"
                        out = fs.open_output_stream(part, buffer_size=1 << 20)
                    index.append((at, doc, len(ids) // encoder.width))
                    out.write(record)
                    at, tokens = at + len(record), tokens + index[-1][2]
        if done is not None:
            yield finish()

    return dealt.mapInArrow(work, "shard int, n_docs long, n_tokens long, n_bytes long")


def _searched(column: str, cuts: list[int], values: list[int]) -> Column:
    """values[i], i being how many cuts lie below a column, by bisection in nested conditions."""

    def half(lo: int, hi: int):
        if lo == hi:
            return F.lit(values[lo])
        mid = (lo + hi) // 2
        return F.when(F.col(column) <= F.lit(int(cuts[mid])), half(lo, mid)).otherwise(half(mid + 1, hi))

    return half(0, len(cuts))


def read_shard(folder: str, shard: int) -> Iterator[tuple[int, np.ndarray]]:
    """Documents of a shard in the order of the file, streamed; each record's checksums are tested."""
    fs, there = file_system(folder)
    with fs.open_input_stream(f"{there}/{shard:08d}.rec", buffer_size=1 << 20) as f:
        held, read = [], 0
        while size := f.read(12):
            n = struct.unpack("<Q", size[:8])[0] if len(size) == 12 and struct.unpack("<I", size[8:])[0] == masked(size[:8]) else -1
            if n < 0:
                raise ValueError("damaged length")
            held.append(f.read(n + 4))
            read += n
            if len(held[-1]) < n + 4:
                raise ValueError("damaged payload")
            if read >= AT_ONCE:
                yield from _checked(held)
                held, read = [], 0
        yield from _checked(held)


def _checked(held: list[bytes]) -> Iterator[tuple[int, np.ndarray]]:
    """Documents of payloads that their checksums follow, all tested before the first is given."""
    payloads = [x[:-4] for x in held]
    for p, x, c in zip(payloads, held, crc32c(payloads).tolist(), strict=True):
        if struct.unpack("<I", x[-4:])[0] != mask(c):
            raise ValueError("damaged payload")
        yield unpack(p)


def read_at(folder: str, shard: int, rows: list[int]) -> Iterator[tuple[int, np.ndarray]]:
    """Chosen records of a shard in the order asked for, each found by the index alone."""
    fs, there = file_system(folder)
    with fs.open_input_stream(f"{there}/{shard:08d}.idx") as f:
        index = np.frombuffer(f.read(), "<i8").reshape(-1, 3)
    with fs.open_input_file(f"{there}/{shard:08d}.rec") as f:
        for r in rows:
            head = f.read_at(12, index[r, 0])
            n = struct.unpack("<Q", head[:8])[0]
            yield unpack(unframe(head + f.read_at(n + 4, index[r, 0] + 12))[0])


def read_records(spark: SparkSession, manifest: DataFrame, folder: str) -> DataFrame:
    """doc_id, start (ids of all documents before it), n_tokens, ids_crc32, shard: of every record in the files. manifest: as write_records returns it, already run."""
    before = Window.orderBy("shard").rowsBetween(Window.unboundedPreceding, -1)
    shards = manifest.select("shard", F.coalesce(F.sum("n_tokens").over(before), F.lit(0)).alias("base"))  # a row for each shard

    def work(batches):
        for b in batches:
            for shard, base in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                out: list[list] = [[], [], [], []]
                for doc, ids in read_shard(folder, shard):
                    for column, x in zip(out, (None if doc == -(2**63) else doc, base, len(ids), zlib.crc32(ids.astype("<u4").tobytes())), strict=True):
                        column.append(x)
                    base += len(ids)
                    if len(out[0]) == 4096:
                        yield batch(out, shard)
                        out = [[], [], [], []]
                yield batch(out, shard)

    def batch(out, shard):
        return pa.RecordBatch.from_arrays([*(pa.array(x, pa.int64()) for x in out), pa.array([shard] * len(out[0]), pa.int32())], names=["doc_id", "start", "n_tokens", "ids_crc32", "shard"])

    n = max(1, manifest.count())
    return shards.repartitionById(n, F.col("shard")).mapInArrow(work, "doc_id long, start long, n_tokens long, ids_crc32 long, shard int")
