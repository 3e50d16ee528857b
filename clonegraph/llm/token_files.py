"""Token ids as binary files: frequency-ranked ids in byte-aligned variable-length code.

An id is replaced by its rank among all ids of the corpus (commonest first), and a rank takes one
to four bytes. A block keeps the lengths apart from the bytes: a control byte holds the lengths of
four ranks, two bits each. Decoding is a numpy lookup in a table of 256 control bytes.

A file is a Parquet file of blocks (written by Spark's committer, so lost executors and any file
system are provided for); blocks hold whole documents with their ids and counts, and blocks in
(shard, start) order hold the documents in ascending order. One more block (shard -1) holds the ids by
rank, so the files alone suffice to decode them. Null texts are empty: one end id. Very long texts are
encoded window by window. Repeated ids keep all their rows, ordered by content; null ids come first; an
empty table gives no rows. Columns besides doc_id and text, whatever their names, are not read.
"""

from __future__ import annotations

import zlib

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import kernels
from .runtime import as_text, batches_of, byte_view, discard, materialize, partitions

BLOCK_IDS, SLICE, END = 1 << 18, 512, 0
CHUNK = 1024
#: Code points encoded together (a worker holds about forty bytes for each); longer texts go in windows.
LIMIT = 1 << 19
#: Rows of an Arrow batch of texts.
ROWS = 2048
#: Places for pre-tokens that a worker remembers (14 bytes each), ids they may have together, and the longest of them.
SLOTS, POOL, LONGEST = 1 << 21, 1 << 22, 64
LETTER, NUMBER, BLANK, OTHER = range(4)
# What a lone apostrophe takes with it.
ENDINGS = ("s", "t", "re", "ve", "m", "ll", "d")
LENGTHS = (np.arange(256)[:, None] >> np.array([0, 2, 4, 6]) & 3) + 1


def encode(ranks: np.ndarray) -> tuple[bytes, bytes]:
    """Control bytes and data bytes of unsigned 32-bit numbers."""
    ranks = np.ascontiguousarray(ranks, "<u4")
    size = 1 + (ranks > 0xFF).astype(np.uint8) + (ranks > 0xFFFF) + (ranks > 0xFFFFFF)
    data = ranks.view(np.uint8).reshape(-1, 4)[np.arange(4) < size[:, None]]
    code = np.zeros(-(-len(ranks) // 4) * 4, np.uint8)
    code[: len(ranks)] = size - 1
    code = code.reshape(-1, 4)
    control = code[:, 0] | code[:, 1] << 2 | code[:, 2] << 4 | code[:, 3] << 6
    return control.astype(np.uint8).tobytes(), data.tobytes()


def decode(control: bytes, data: bytes, n: int) -> np.ndarray:
    """The ``n`` numbers behind control and data bytes."""
    size = LENGTHS[np.frombuffer(control, np.uint8)].ravel()[:n]
    start = np.concatenate([[0], np.cumsum(size)])[:-1]
    raw = np.concatenate([np.frombuffer(data, np.uint8), np.zeros(3, np.uint8)]).astype(np.uint32)
    out = raw[start]
    for i in (1, 2, 3):
        more = np.flatnonzero(size > i)
        out[more] |= raw[start[more] + i] << np.uint32(8 * i)
    return out


class Splitter:
    """Where the pre-tokens of ``_tokenizer_assets.PATTERN`` begin, for many texts at once.

    Code points are letters, numbers, white space or others, and a run of one class is a pre-token; the last space before
    a run goes with it, the rest of the white space is by itself, and a lone apostrophe takes its endings.
    """

    def __init__(self):
        import regex

        every = "".join(chr(i) for i in range(0x110000) if not 0xD800 <= i < 0xE000)
        self.kind = np.full(0x110000, OTHER, np.uint8)
        for kind, pattern in ((LETTER, r"\p{L}"), (NUMBER, r"\p{N}"), (BLANK, r"\s")):
            self.kind[np.frombuffer("".join(regex.findall(pattern, every)).encode("utf-32-le"), np.uint32)] = kind

    def starts(self, x: np.ndarray, offs: np.ndarray) -> np.ndarray:
        """Marks the first code point of each pre-token of texts that lie one after another, at ``offs``."""
        n, first = len(x), offs[:-1][np.diff(offs) > 0]
        kind = self.kind[x]
        inner = np.ones(n + 1, bool)  # not the first of a text, nor beyond the last
        inner[first] = inner[n] = False
        start = np.ones(n, bool)
        np.not_equal(kind[1:], kind[:-1], out=start[1:])
        start[first] = True
        blank = kind == BLANK
        last = np.flatnonzero(blank[:-1] & ~blank[1:] & inner[1:n])  # white space that a run follows
        start[last] = True
        start[last[x[last] == 32] + 1] = False
        quote = np.flatnonzero((x == 39) & start)
        quote = quote[inner[quote + 1]]
        if len(quote):
            one, two = x[quote + 1], np.where(inner[np.minimum(quote + 2, n)], x[np.minimum(quote + 2, n - 1)], 0)
            size = np.zeros(len(quote), np.int64)
            for ending in ENDINGS:
                fits = one == ord(ending[0])
                size[fits & (two == ord(ending[1])) if len(ending) > 1 else fits] = 1 + len(ending)
            quote, size = quote[size > 0], size[size > 0]
            start[quote + 1] = False
            start[(quote + size)[quote + size < n]] = True
        return start


class Memory:
    """Ids of pre-tokens by 64-bit hash, in tables of fixed size. A key lies at one of two places; newer keys push out older ones."""

    def __init__(self, kind: str):
        self.keys, self.at, self.size = np.zeros(SLOTS, np.uint64), np.zeros(SLOTS, np.uint32), np.zeros(SLOTS, np.uint16)
        self.pool, self.used = np.zeros(1 << 16, kind), 0

    @staticmethod
    def places(keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        mask = np.uint64(SLOTS - 1)
        return (keys >> np.uint64(1) & mask).astype(np.int64), (keys >> np.uint64(33) & mask).astype(np.int64)

    def find(self, keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The place of each key and whether it is known."""
        place, other = self.places(keys)
        known = self.keys[place] == keys
        rest = np.flatnonzero(~known)
        place[rest] = other[rest]
        known[rest] = self.keys[other[rest]] == keys[rest]
        return place, known

    def keep(self, ids: np.ndarray) -> int:
        """Where in the pool the ids are now."""
        if self.used + len(ids) > len(self.pool):
            self.pool = np.concatenate([self.pool[: self.used], np.zeros(max(len(ids), self.used), self.pool.dtype)])
        self.pool[self.used : self.used + len(ids)] = ids
        self.used += len(ids)
        return self.used - len(ids)

    def add(self, keys: np.ndarray, at: np.ndarray, size: np.ndarray) -> None:
        place, other = self.places(keys)
        place = np.where(self.keys[place] == 0, place, other)
        self.keys[place], self.at[place], self.size[place] = keys, at, size

    def trim(self) -> None:
        if self.used > POOL:
            self.keys[:], self.used = 0, 0


class Ids:
    """Ids of texts, as the tokenizers library gives them for the whole text.

    Texts are cut at the tokenizer's added tokens, which the library takes out first. Of what lies between, pre-tokens are
    hashed and looked up all together; those not known are encoded by the library, once for a run of texts, and remembered
    (the library never merges across pre-tokens). Very long texts go window by window, each ending where a pre-token ends.
    """

    def __init__(self, model: str):
        import regex
        from tokenizers import Tokenizer, pre_tokenizers

        self.tokenizer = Tokenizer.from_str(model)
        added = self.tokenizer.get_added_tokens_decoder()
        # a token that takes white space or asks for word borders is left to the library, with the whole text
        self.whole = Tokenizer.from_str(model) if any(t.lstrip or t.rstrip or t.single_word for t in added.values()) else None
        self.tokenizer.encode_special_tokens = True
        # pieces come split and are remembered here, so the library needs neither its own pattern nor its cache
        self.tokenizer.pre_tokenizer = pre_tokenizers.ByteLevel(add_prefix_space=False, use_regex=False)
        self.tokenizer.model._resize_cache(0)
        self.kind = id_kind(self.tokenizer.get_vocab_size())
        self.width = np.zeros(self.tokenizer.get_vocab_size(), np.int64)  # a byte is a character of the vocabulary
        for token, i in self.tokenizer.get_vocab().items():
            self.width[i] = len(token)
        self.splitter, self.memory = Splitter(), Memory(self.kind)
        self.values = np.random.default_rng(7).integers(1, 1 << 63, 0x110000, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
        self.added = {t.content: i for i, t in added.items()}
        # where several begin at one place the library takes the longest
        self.cut = regex.compile("|".join(map(regex.escape, sorted(self.added, key=len, reverse=True)))) if self.added else None

    def library(self, pieces: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Ids of pieces one after another, and how many each has."""
        ids = np.array(self.tokenizer.encode_batch_fast([pieces], is_pretokenized=True, add_special_tokens=False)[0].ids, self.kind)
        ends = np.searchsorted(np.cumsum(self.width[ids]), np.cumsum([len(p.encode()) for p in pieces])) + 1
        return ids, np.diff(ends, prepend=0)

    def run(self, texts: list[str], window: bool = False) -> tuple[np.ndarray, np.ndarray, int]:
        """Ids of texts one after another, how many each has, and the code points done: less than all if ``window`` says that the text goes on."""
        joined = "".join(texts)
        x = np.frombuffer(joined.encode("utf-32-le"), np.uint32)
        offs = np.concatenate([[0], np.cumsum([len(t) for t in texts], dtype=np.int64)])
        if not len(x):
            return np.zeros(0, self.kind), np.zeros(len(texts), np.int64), 0
        begin = np.flatnonzero(self.splitter.starts(x, offs))
        done = len(x)
        if window:  # the last two may be other pre-tokens in the light of what follows
            if len(begin) < 3:
                return np.zeros(0, self.kind), np.zeros(1, np.int64), 0
            done, begin = int(begin[-2]), begin[:-2]
        end = np.append(begin[1:], done)
        prefix = kernels.prefix_sums(x[:done], self.values)
        keys = kernels.mix(kernels.span_hash(prefix, begin, end)) | np.uint64(1)
        self.memory.trim()
        place, known = self.memory.find(keys)
        known &= end - begin <= LONGEST
        at, size = self.memory.at[place].astype(np.int64), self.memory.size[place].astype(np.int64)
        if len(new := np.flatnonzero(~known)):
            long = end[new] - begin[new] > LONGEST
            _, one, of = np.unique(keys[new[~long]], return_index=True, return_inverse=True)
            who = np.concatenate([new[~long][one], new[long]])
            ids, count = self.library([joined[a:b] for a, b in zip(begin[who].tolist(), end[who].tolist())])
            where = self.memory.keep(ids) + np.cumsum(count) - count
            self.memory.add(keys[who[: len(one)]], where[: len(one)], count[: len(one)])
            of = np.concatenate([of, np.arange(len(one), len(who))])
            new = np.concatenate([new[~long], new[long]])
            at[new], size[new] = where[of], count[of]
        upto = np.concatenate([[0], np.cumsum(size)])
        ids = self.memory.pool[np.repeat(at - upto[:-1], size) + np.arange(upto[-1])]
        return ids, np.diff(upto[np.searchsorted(begin, np.minimum(offs, done))]), done

    def long(self, text: str) -> np.ndarray:
        parts, at, width = [], 0, LIMIT
        while len(text) - at > width:
            ids, _, done = self.run([text[at : at + width]], window=True)
            at, width = at + done, LIMIT if done else 2 * width
            parts.append(ids)
        return np.concatenate([*parts, self.run([text[at:]])[0]])

    def pieces(self, texts: list[str], end: int | None):
        """Parts of texts between added tokens: text number, part, the id after it (-1: none)."""
        last = -1 if end is None else end
        for r, text in enumerate(texts):
            at = 0
            if self.cut and not self.whole and self.cut.search(text):
                for m in self.cut.finditer(text):
                    yield r, text[at : m.start()], self.added[m[0]]
                    at = m.end()
            yield r, text[at:], last

    def of(self, texts: list[str], end: int | None = None) -> tuple[np.ndarray, np.ndarray]:
        """Ids of texts one after another, ``end`` after each, and how many each has."""
        row, part, tail = zip(*self.pieces(texts, end)) if texts else ((), (), ())
        found, sizes, held, length = [], [], [], 0

        def flush():
            nonlocal held, length
            if held:
                ids, size, _ = self.run(held)
                found.append(ids)
                sizes.append(size)
            held, length = [], 0

        for t in part:
            alone = self.whole and self.cut.search(t)
            if alone or len(t) > LIMIT:
                flush()
                found.append(np.array(self.whole.encode(t, add_special_tokens=False).ids, self.kind) if alone else self.long(t))
                sizes.append(np.array([len(found[-1])]))
                continue
            if length + len(t) > LIMIT:
                flush()
            held.append(t)
            length += len(t)
        flush()
        ids, size, tail = np.concatenate([np.zeros(0, self.kind), *found]), np.concatenate([np.zeros(0, np.int64), *sizes]), np.array(tail, np.int64)
        some = tail >= 0
        ids = np.insert(ids, np.cumsum(size)[some], tail[some].astype(self.kind))
        return ids, np.bincount(np.array(row, np.int64), size + some, len(texts)).astype(np.int64)


def id_kind(vocabulary: int) -> np.dtype:
    """How ids are kept before they are ranked: 16 bits where they suffice."""
    return np.dtype("<u2" if vocabulary <= 1 << 16 else "<u4")


_ids: dict[str, Ids] = {}


def ids_of(model: str) -> Ids:
    """One encoder for all tasks of a worker."""
    if model not in _ids:
        _ids.clear()
        _ids[model] = Ids(model)
    return _ids[model]


def forget() -> None:
    """Drops what this worker remembered, once texts are encoded."""
    _ids.clear()


def binary(ids: np.ndarray, size: np.ndarray) -> pa.Array:
    """Rows of ``size`` ids each as a column of bytes."""
    offs = np.concatenate([[0], np.cumsum(size)]) * ids.itemsize
    return pa.Array.from_buffers(pa.large_binary(), len(size), [None, pa.py_buffer(offs.astype(np.int64)), pa.py_buffer(np.ascontiguousarray(ids))]).cast(pa.binary())


def tokenized(docs: DataFrame, model: str, end: int | None = END) -> DataFrame:
    """doc_id and its ids (see ``id_kind``), with ``end`` at the end. ``model``: the tokenizer's JSON text."""

    def run(batches):
        encoder = ids_of(model)
        for b in batches:
            for lo in range(0, b.num_rows, SLICE):
                part = b.slice(lo, SLICE)
                ids, size = encoder.of(part.column(1).to_pylist(), end)
                yield pa.RecordBatch.from_arrays([part.column(0), binary(ids, size)], names=["doc_id", "ids"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), as_text().alias("text")).mapInArrow(run, "doc_id long, ids binary")


def ranks(tokens: DataFrame, vocabulary: int) -> np.ndarray:
    """rank[id], commonest first, ties to the smaller id. Counts leave each task as a few fixed-size rows."""
    n, kind = -(-vocabulary // CHUNK), id_kind(vocabulary)

    def count(batches):
        forget()
        total = np.zeros(n * CHUNK, np.int64)
        for b in batches:
            buf, _ = byte_view(b.column(0))
            total += np.bincount(np.frombuffer(buf.tobytes(), kind), minlength=n * CHUNK)
        some = [i for i in range(n) if total[i * CHUNK : (i + 1) * CHUNK].any()]
        yield pa.RecordBatch.from_arrays([pa.array(some, pa.int32()), pa.array([total[i * CHUNK : (i + 1) * CHUNK].tobytes() for i in some], pa.binary())], names=["chunk", "counts"])

    def add(batches):
        total: dict[int, np.ndarray] = {}
        for b in batches:
            for i, c in zip(b.column(0).to_pylist(), b.column(1).to_pylist()):
                total[i] = total.get(i, 0) + np.frombuffer(c, np.int64)
        yield pa.RecordBatch.from_arrays([pa.array(list(total), pa.int32()), pa.array([c.tobytes() for c in total.values()], pa.binary())], names=["chunk", "counts"])

    parts = tokens.select("ids").mapInArrow(count, "chunk int, counts binary").repartition(n, "chunk").mapInArrow(add, "chunk int, counts binary")
    counts = np.zeros(n * CHUNK, np.int64)
    for r in parts.collect():
        counts[r["chunk"] * CHUNK : (r["chunk"] + 1) * CHUNK] = np.frombuffer(r["counts"], np.int64)
    order = np.lexsort((np.arange(len(counts)), -counts))
    rank = np.empty(len(counts), np.uint32)
    rank[order] = np.arange(len(counts), dtype=np.uint32)
    return rank


#: The shard of the block of ids by rank.
RANKS = -1
BLOCKS = "shard int, start long, n int, doc_ids array<long>, counts array<int>, control binary, data binary"


def blocks(tokens: DataFrame, rank: np.ndarray, vocabulary: int) -> DataFrame:
    """Blocks of whole documents in ascending doc_id order; ``start`` counts ids within the shard."""

    kind = id_kind(vocabulary)

    def run(batches):
        shard, start, ids, docs, counts, size = TaskContext.get().partitionId(), 0, [], [], [], 0

        def made():
            control, data = encode(rank[np.frombuffer(b"".join(ids), kind)])
            return pa.RecordBatch.from_arrays(
                [pa.array([shard], pa.int32()), pa.array([start], pa.int64()), pa.array([size], pa.int32()), pa.array([docs], pa.list_(pa.int64())), pa.array([counts], pa.list_(pa.int32())), pa.array([control], pa.binary()), pa.array([data], pa.binary())],
                names=["shard", "start", "n", "doc_ids", "counts", "control", "data"],
            )

        forget()
        for i, raw in (row for b in batches for lo in range(0, b.num_rows, SLICE) for row in zip(*(c.to_pylist() for c in b.slice(lo, SLICE).columns))):
            ids.append(raw)
            docs.append(i)
            counts.append(len(raw) // kind.itemsize)
            size += counts[-1]
            if size >= BLOCK_IDS:
                yield made()
                start, ids, docs, counts, size = start + size, [], [], [], 0
        if docs:
            yield made()

    ordered = tokens.repartitionByRange(partitions(tokens.sparkSession), "doc_id").sortWithinPartitions("doc_id", "ids")
    return ordered.mapInArrow(run, BLOCKS)


def ranked(spark: SparkSession, rank: np.ndarray) -> DataFrame:
    """The block that holds the ids by rank, in the code of the others (in which a number is its own rank)."""
    control, data = encode(np.argsort(rank).astype(np.uint32))
    return spark.createDataFrame([(RANKS, 0, len(rank), [], [], control, data)], BLOCKS)


def read_back(files: DataFrame) -> DataFrame:
    """Per document of the files: doc_id, start, ids (32-bit little-endian). The files are all that it needs."""
    spark = files.sparkSession
    table = files.where(F.col("shard") == RANKS).select("n", "control", "data").first()
    id_of = decode(table["control"], table["data"], table["n"])
    files = files.where(F.col("shard") != RANKS)
    sizes = sorted((r["shard"], r["n"]) for r in files.groupBy("shard").agg(F.sum("n").alias("n")).collect())
    before, total = [], 0
    for shard, n in sizes:
        before.append((shard, total))
        total += n
    offsets = F.broadcast(spark.createDataFrame(before, "shard int, before long"))

    def run(batches):
        forget()
        for b in batches:
            for start, n, docs, counts, control, data in (tuple(c[i].as_py() for c in b.columns) for i in range(b.num_rows)):
                ids = id_of[decode(control, data, n)].astype("<u4")
                ends = np.cumsum(counts)
                yield pa.RecordBatch.from_arrays([pa.array(docs, pa.int64()), pa.array(start + ends - np.array(counts), pa.int64()), pa.array([ids[e - c : e].tobytes() for c, e in zip(counts, ends)], pa.binary())], names=["doc_id", "start", "ids"])

    joined = files.join(offsets, "shard").select((F.col("start") + F.col("before")).alias("start"), "n", "doc_ids", "counts", "control", "data")
    return joined.mapInArrow(run, "doc_id long, start long, ids binary")


def write(docs: DataFrame, model: str, vocabulary: int, path: str | None = None, end: int | None = END) -> DataFrame:
    """Encodes and writes all documents; gives the files as a table of blocks, one of which holds the ids by rank."""
    with batches_of(docs.sparkSession, ROWS):
        tokens = materialize(tokenized(docs, model, end))
    rank = ranks(tokens, vocabulary)
    made = blocks(tokens, rank, vocabulary).unionByName(ranked(docs.sparkSession, rank))
    if path:
        made.write.option("compression", "zstd").parquet(path)
        files = docs.sparkSession.read.schema(BLOCKS).parquet(path)
    else:
        files = materialize(made)
    discard(tokens)
    return files


def digest(docs: DataFrame, model_path: str) -> DataFrame:
    """Per document, from the files: start, number of ids and their checksum."""
    with open(model_path, encoding="utf-8") as f:
        model = f.read()
    from tokenizers import Tokenizer

    files = write(docs, model, Tokenizer.from_str(model).get_vocab_size())

    def run(batches):
        for b in batches:
            raw = b.column(2).to_pylist()
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array([len(r) // 4 for r in raw], pa.int64()), pa.array([zlib.crc32(r) for r in raw], pa.int64())], names=["doc_id", "start", "n_tokens", "ids_crc32"])

    return read_back(files).mapInArrow(run, "doc_id long, start long, n_tokens long, ids_crc32 long")
