"""Byte-level BPE through a table of distinct words.

Words are split in Spark by the tokenizer's own pre-token pattern. The words of a block of documents are numbered:
a document becomes the places of its words in the block's list, and the list itself goes out once, by buckets of
a hash of the word. All occurrences of a word in lists meet in one bucket, where it is encoded once; its ids
come back to the block by place, and from there to every document by position. No word is treated apart:
a word has one row per block at most, so the most frequent ones are no burden. Documents, lists and
returning ids are dealt by one shuffle of packed numbers each. Decoding joins ids to byte pieces: piece ids
are dense, so the join with the table of pieces (bounded by the vocabulary) is by position.

Blocks end at BLOCK_WORDS words or BLOCK_DISTINCT distinct ones, whole documents each, so a worker holds one block or the
distinct words of one bucket, never a task's share. A very long text is a block of its own.

Null texts count as empty and give no ids. Repeated rows (ties of any kind) stay repeated rows. Extra columns pass
through ``encode`` whatever their names; an existing column ``ids`` is replaced. An empty table gives an empty result.
"""

from __future__ import annotations

import hashlib
import json
import sys
import types
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.pandas.types import to_arrow_type

from pairsieve.runtime import bound_arrow, lean, repeatable

# The white space of the pre-token pattern (Unicode White_Space) and the pattern itself.
_SPACE = r"\t-\r \x{85}\x{A0}\x{1680}\x{2000}-\x{200A}\x{2028}\x{2029}\x{202F}\x{205F}\x{3000}"
_WORD = (
    r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+"
    rf"| ?[^{_SPACE}\p{{L}}\p{{N}}]+|[{_SPACE}]+(?![^{_SPACE}])|[{_SPACE}]+"
)

#: Words, and distinct words, after which a block of documents ends.
BLOCK_WORDS, BLOCK_DISTINCT = 2_500_000, 250_000
#: Buckets of the word table. A worker holds the distinct words of one.
BUCKETS = 4096
#: Words that a worker of the record writer remembers (about 100 bytes each).
MEMO_WORDS = 600_000
#: Words handled together inside a worker.
SLICE_WORDS = 400_000


def tokenizer_json(path: str) -> str:
    """The tokenizer file without truncation and padding, read on the driver."""
    with open(path, encoding="utf-8") as f:
        spec = json.load(f)
    spec["truncation"] = spec["padding"] = None
    return json.dumps(spec)


def special_strings(spec_json: str) -> list[str]:
    """Contents of the added tokens; these are cut out of a text before words are split."""
    return [t["content"] for t in json.loads(spec_json).get("added_tokens", [])]


def split_words(text: Column, specials: list[str]) -> Column:
    """Pre-tokens of a text, in order, inside the JVM. Null is empty."""
    text = F.coalesce(text, F.lit(""))
    plain = F.regexp_extract_all(text, F.lit(f"({_WORD})"), F.lit(1))
    if not specials:
        return plain
    has = F.lit(False)
    for x in specials:
        has = has | F.contains(text, F.lit(x))
    # A special token ends its segment, so each stretch between two of them is split by itself.
    around = "|".join(f"(?=\\Q{x}\\E)|(?<=\\Q{x}\\E)" for x in specials)
    parts = F.split(text, around)
    known = F.array(*[F.lit(s) for s in specials])
    cut_up = F.flatten(
        F.transform(
            parts,
            lambda p: F.when(F.array_contains(known, p), F.array(p)).otherwise(
                F.regexp_extract_all(p, F.lit(f"({_WORD})"), F.lit(1))
            ),
        )
    )
    return F.when(has, cut_up).otherwise(plain)


class WordCoder:
    """Ids of words inside one worker, remembered from batch to batch and task to task."""

    def __init__(self, spec_json: str):
        from tokenizers import Tokenizer

        self.library = Tokenizer.from_str(spec_json)
        self.model, self.letters = self.library.model, byte_letters()
        self.special = {x: self.library.token_to_id(x) for x in special_strings(spec_json)}
        self.place: dict[str, int] = {}
        self.ids, self.starts, self.sizes = np.zeros(0, np.uint32), np.zeros(0, np.int64), np.zeros(0, np.int64)

    def encode_word(self, word: str) -> list[int]:
        """Ids of one pre-token: the library's merge model on the letters of its bytes."""
        if word in self.special:
            return [self.special[word]]
        if word.isascii() and (word.isalnum() or word[1:].isalnum() and word[0] == " "):
            letters = word.replace(" ", self.letters[32])
        else:
            letters = word.encode().decode("latin-1").translate(self.letters)
        return [t.id for t in self.model.tokenize(letters)]

    def encode_words(self, words: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """All ids of the words one after another, and how many each word has."""
        if not len(words):
            return np.zeros(0, np.uint32), np.zeros(0, np.int64)
        coded = words.dictionary_encode()
        distinct = coded.dictionary.to_pylist()
        at = np.fromiter((self.place.get(w, -1) for w in distinct), np.int64, len(distinct))
        starts, sizes, pool = np.zeros(len(distinct), np.int64), np.zeros(len(distinct), np.int64), self.ids
        found = at >= 0
        starts[found], sizes[found] = self.starts[at[found]], self.sizes[at[found]]
        rest = np.flatnonzero(~found)
        if len(rest):
            fresh = [self.encode_word(distinct[i]) for i in rest]
            sizes[rest] = [len(x) for x in fresh]
            starts[rest] = len(pool) + np.concatenate([[0], np.cumsum(sizes[rest])[:-1]])
            pool = np.concatenate([pool, np.array([i for x in fresh for i in x], np.uint32)])
            self.keep([distinct[i] for i in rest], pool, starts[rest], sizes[rest])
        codes = coded.indices.to_numpy()
        each = sizes[codes]
        first = np.cumsum(each) - each
        total = int(each.sum())
        take = np.arange(total, dtype=np.int64) + np.repeat(starts[codes] - first, each)
        return pool[take], each

    def keep(self, words: list[str], pool: np.ndarray, starts: np.ndarray, sizes: np.ndarray) -> None:
        """Add words to the worker's own table, until it holds MEMO_WORDS."""
        if len(self.place) + len(words) > MEMO_WORDS:
            return
        self.place.update(zip(words, range(len(self.starts), len(self.starts) + len(words))))
        self.ids = pool
        self.starts, self.sizes = np.concatenate([self.starts, starts]), np.concatenate([self.sizes, sizes])

    def slices(self, words: pa.ListArray) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
        """(first row, end row, ids, id offsets of the rows) for stretches of about SLICE_WORDS words."""
        offsets = words.offsets.to_numpy().astype(np.int64)
        for row, end in stretches(offsets):
            ids, each = self.encode_words(words.values.slice(offsets[row], offsets[end] - offsets[row]))
            yield row, end, ids, np.concatenate([[0], np.cumsum(each)])[offsets[row : end + 1] - offsets[row]]


def stretches(offsets: np.ndarray) -> Iterator[tuple[int, int]]:
    """(first row, end row) of stretches of whole rows with about SLICE_WORDS words."""
    row, rows = 0, len(offsets) - 1
    while row < rows:
        end = max(row + 1, int(np.searchsorted(offsets, offsets[row] + SLICE_WORDS, "right")) - 1)
        yield row, end
        row = end


def _worker(spec_json: str) -> types.ModuleType:
    """What this worker process keeps: Spark reuses workers, so later tasks find the tokenizer of earlier ones.
    Held outside this module, whose functions reach workers by value."""
    held = sys.modules.setdefault("_pairsieve_worker", types.ModuleType("_pairsieve_worker"))
    if getattr(held, "spec", None) != spec_json:
        held.spec, held.coder, held.decoder = spec_json, WordCoder(spec_json), None
    return held


def worker_coder(spec_json: str) -> WordCoder:
    return _worker(spec_json).coder


def worker_decoder(spec_json: str) -> PieceDecoder:
    held = _worker(spec_json)
    held.decoder = held.decoder or PieceDecoder(spec_json)
    return held.decoder


class PieceDecoder:
    """Bytes of ids by a join with the id-to-piece table of the tokenizer."""

    def __init__(self, spec_json: str):
        spec = json.loads(spec_json)
        byte_of = {c: b for b, c in byte_letters().items()}
        pieces: dict[int, bytes] = {i: bytes(byte_of[c] for c in p) for p, i in spec["model"]["vocab"].items()}
        pieces |= {t["id"]: t["content"].encode() for t in spec.get("added_tokens", [])}
        self.pieces = pa.array([pieces.get(i, b"") for i in range(max(pieces) + 1)], pa.large_binary())
        self.numerals = pa.array([b"%d," % i for i in range(len(self.pieces))], pa.large_binary())

    @staticmethod
    def joined(table: pa.Array, ids: np.ndarray, bounds: np.ndarray) -> Iterator[bytes]:
        """The entries of the ids of each row, one after another."""
        met = table.take(pa.array(ids))
        ends = np.frombuffer(met.buffers()[1], np.int64)[: len(ids) + 1] if len(ids) else np.zeros(1, np.int64)
        data = memoryview(met.buffers()[2]) if len(ids) and met.buffers()[2] else memoryview(b"")
        for a, b in zip(ends[bounds[:-1]], ends[bounds[1:]]):
            yield bytes(data[a:b])

    def raw(self, ids: np.ndarray, bounds: np.ndarray) -> Iterator[bytes]:
        """The decoded bytes of each row."""
        return self.joined(self.pieces, ids, bounds)

    def listed(self, ids: np.ndarray, bounds: np.ndarray) -> Iterator[bytes]:
        """The decimal ids of each row, each with a comma behind it."""
        return self.joined(self.numerals, ids, bounds)

    def texts(self, ids: np.ndarray, bounds: np.ndarray) -> Iterator[str]:
        for raw in self.raw(ids, bounds):
            yield raw.decode("utf-8", "replace")


def byte_letters() -> dict[int, str]:
    """The letter that stands for each byte in a byte-level vocabulary: printable bytes for
    themselves, the others by code points from 256 on."""
    plain = [*range(ord("!"), ord("~") + 1), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    rest = [b for b in range(256) if b not in set(plain)]
    return {b: chr(b) for b in plain} | {b: chr(256 + k) for k, b in enumerate(rest)}


def pack(values: np.ndarray, bounds: np.ndarray) -> pa.Array:
    """Rows of whole numbers as binary: seven bits to a byte, low bits first, the last byte of a number under 128."""
    values = values.astype(np.uint64)
    sizes = np.ones(len(values), np.int64)
    for k in range(1, 5):
        sizes += values >= np.uint64(1 << 7 * k)
    ends = np.cumsum(sizes)
    out = np.zeros(int(ends[-1]) if len(ends) else 0, np.uint8)
    starts = ends - sizes
    for k in range(int(sizes.max()) if len(sizes) else 0):
        some = sizes > k
        low = (values[some] >> np.uint64(7 * k)).astype(np.uint8) & 127
        out[starts[some] + k] = low | ((sizes[some] > k + 1).astype(np.uint8) << 7)
    at = np.concatenate([[0], ends])[bounds].astype(np.int64)
    return pa.Array.from_buffers(pa.large_binary(), len(at) - 1, [None, pa.py_buffer(at), pa.py_buffer(out)]).cast(pa.binary())


def unpack(rows: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(all numbers, bounds of the rows) of what ``pack`` made."""
    if not len(rows):
        return np.zeros(0, np.int64), np.zeros(1, np.int64)
    rows = rows.cast(pa.large_binary())
    at = np.frombuffer(rows.buffers()[1], np.int64)[rows.offset : rows.offset + len(rows) + 1]
    raw = np.frombuffer(rows.buffers()[2] or b"", np.uint8)[at[0] : at[-1]]
    ends = np.flatnonzero(raw < 128)
    starts = np.concatenate([[0], ends[:-1] + 1]) if len(ends) else ends
    values = (raw[starts] & 127).astype(np.int64)
    for k in range(1, 5):
        longer = np.flatnonzero(ends - starts >= k)
        if not len(longer):
            break
        values[longer] |= (raw[starts[longer] + k] & 127).astype(np.int64) << 7 * k
    return values, np.searchsorted(ends, at - at[0])


def number_words(docs: DataFrame, spec_json: str, text: str, keep: list[str]) -> DataFrame:
    """Blocks of documents and the lists of their distinct words.

    Rows of documents: dest (block), row (the columns ``keep``), places (of each word in the block's list). Rows
    of lists: dest (-1 - bucket), block, places, lengths and words (bytes one after another). A block is named by its partition and number, so a repeated
    task names its blocks alike.
    """
    ready = docs.select(F.struct(*[F.col(f"`{c}`") for c in keep]).alias("row"), split_words(F.col(f"`{text}`"), special_strings(spec_json)).alias("words"))
    fields = [("dest", T.LongType()), ("block", T.LongType()), ("row", ready.schema["row"].dataType), ("places", T.BinaryType()), ("lengths", T.BinaryType()), ("words", T.BinaryType())]
    schema = T.StructType([T.StructField(n, t) for n, t in fields])
    names = schema.names

    def number(batches):
        part, turn, place, seen, kind = TaskContext.get().partitionId() << 24, 0, {}, 0, None

        def lists():
            block, words = part + turn, pa.array(list(place), pa.large_string())
            bucket = np.fromiter((zlib.crc32(w.encode()) % BUCKETS for w in place), np.int64, len(place))
            order = np.argsort(bucket, kind="stable")
            bucket = bucket[order]
            first = np.flatnonzero(np.diff(bucket, prepend=-1))
            bounds = np.append(first, len(order))
            words = words.take(pa.array(order))
            ends = np.frombuffer(words.buffers()[1], np.int64)[: len(words) + 1]
            raw = pa.Array.from_buffers(pa.large_binary(), len(first), [None, pa.py_buffer(ends[bounds].copy()), words.buffers()[2]])
            columns = [
                pa.array(-1 - bucket[first]), pa.array(np.full(len(first), block)), pa.nulls(len(first), kind),
                pack(order, bounds), pack(np.diff(ends), bounds), raw.cast(pa.binary()),
            ]
            return pa.RecordBatch.from_arrays(columns, names)

        for batch in batches:
            kind, column = batch.schema.field("row").type, batch.column("words")
            offsets = column.offsets.to_numpy().astype(np.int64)
            for a, b in stretches(offsets):
                coded = column.values.slice(offsets[a], offsets[b] - offsets[a]).dictionary_encode()
                at = np.fromiter((place.setdefault(w, len(place)) for w in coded.dictionary.to_pylist()), np.int64, len(coded.dictionary))
                block, empty = np.full(b - a, part + turn), pa.nulls(b - a, pa.binary())
                packed = pack(at[coded.indices.to_numpy()], offsets[a : b + 1] - offsets[a])
                yield pa.RecordBatch.from_arrays([pa.array(block), pa.array(block), batch.column("row").slice(a, b - a), packed, empty, empty], names)
                seen += offsets[b] - offsets[a]
                if seen >= BLOCK_WORDS or len(place) >= BLOCK_DISTINCT:
                    yield lists()
                    turn, place, seen = turn + 1, {}, 0
        if place:
            yield lists()

    return ready.mapInArrow(lean(number), schema)


def encode_lists(numbered: DataFrame, spec_json) -> DataFrame:
    """(block, places, sizes, ids) of the lists of words: every distinct word of a bucket is encoded once."""

    def encode(batches):
        coder, bucket, known = worker_coder(spec_json.value), None, {}
        for batch in batches:
            # The rows of documents share the shuffle and pass by; a filter in the plan would part the two readers.
            batch = batch.filter(pc.less(batch.column("dest"), 0))
            if not len(batch):
                continue
            lengths, bounds = unpack(batch.column("lengths"))
            raw, ends = b"".join(batch.column("words").to_pylist()), np.concatenate([[0], np.cumsum(lengths)])
            words = pa.Array.from_buffers(pa.large_string(), len(lengths), [None, pa.py_buffer(ends), pa.py_buffer(raw)]).to_pylist()
            found = []
            for dest, x, y in zip(batch.column("dest").to_pylist(), bounds, bounds[1:]):
                if dest != bucket:
                    bucket, known = dest, {}
                for w in words[x:y]:
                    if w not in known:
                        known[w] = coder.encode_word(w)
                found += [known[w] for w in words[x:y]]
            sizes = np.fromiter(map(len, found), np.int64, len(found))
            ids = np.fromiter((i for x in found for i in x), np.int64, int(sizes.sum()))
            columns = [batch.column("block"), batch.column("places"), pack(sizes, bounds), pack(ids, np.concatenate([[0], np.cumsum(sizes)])[bounds])]
            yield pa.RecordBatch.from_arrays(columns, ["block", "places", "sizes", "ids"])

    return numbered.sortWithinPartitions("dest").mapInArrow(lean(encode), "block long, places binary, sizes binary, ids binary")


def _coded(docs: DataFrame, path: str, text: str, keep: list[str], kinds: list[T.StructField], make) -> DataFrame:
    """The columns ``keep`` of ``docs`` and those of ``kinds``, which ``make(spec)(ids, bounds)`` gives as Arrow arrays."""
    bound_arrow(docs.sparkSession)
    spec = tokenizer_json(path)
    shared = docs.sparkSession.sparkContext.broadcast(spec)
    numbered = number_words(repeatable(docs), spec, text, keep).repartition("dest")
    schema = T.StructType([T.StructField("row", numbered.schema["row"].dataType), *kinds])
    to_arrow = [pa.field(k.name, to_arrow_type(k.dataType)) for k in kinds]

    def place(rows: pa.Table, lists: pa.Table) -> pa.Table:
        """The documents of one block with the ids of its list."""
        kind = rows.schema.field("row")
        if not len(rows) or rows["dest"][0].as_py() < 0:
            return pa.schema([kind, *to_arrow]).empty_table()
        lists = lists.combine_chunks()
        places, sizes, ids = (unpack(_whole(lists[c]))[0] for c in ("places", "sizes", "ids"))
        size_of, start_of = np.zeros(len(places), np.int64), np.zeros(len(places), np.int64)
        size_of[places], start_of[places] = sizes, np.cumsum(sizes) - sizes
        step, made = make(shared.value), []
        packed = _whole(rows["places"])
        words, bounds = unpack(packed)
        for a, b in stretches(bounds):
            at = words[bounds[a] : bounds[b]]
            each = size_of[at]
            ends = np.cumsum(each)
            take = np.arange(int(each.sum())) + np.repeat(start_of[at] - (ends - each), each)
            made.append(step(ids[take], np.concatenate([[0], ends])[bounds[a : b + 1] - bounds[a]]))
        columns = [pa.chunked_array(c, f.type) for c, f in zip(zip(*made), to_arrow)]
        return pa.table([rows["row"], *columns], schema=pa.schema([kind, *to_arrow]))

    lists = encode_lists(numbered, shared)
    met = numbered.groupBy("dest").cogroup(lists.groupBy("block")).applyInArrow(place, schema)
    return met.select(*[F.col("row").getField(c).alias(c) for c in keep], *[k.name for k in kinds])


def _whole(column: pa.ChunkedArray) -> pa.Array:
    found = column.combine_chunks()
    return found.combine_chunks() if isinstance(found, pa.ChunkedArray) else found


def encode(docs: DataFrame, path: str, text: str = "text", keep: list[str] | None = None) -> DataFrame:
    """The columns ``keep`` of ``docs`` (all by default) with ``ids`` (array<int>): the token ids of the text."""
    keep = [c for c in keep or docs.columns if c.lower() != "ids"]
    lists = T.StructField("ids", T.ArrayType(T.IntegerType(), False))

    def make(spec):
        def step(ids, bounds):
            return (pa.ListArray.from_arrays(pa.array(bounds.astype(np.int32)), pa.array(ids.astype(np.int32)), type=to_arrow_type(lists.dataType)),)

        return step

    return _coded(docs, path, text, keep, [lists], make)


def decode(coded: DataFrame, path: str, ids: str = "ids", out: str = "decoded") -> DataFrame:
    """``coded`` with a column ``out``: the text of its ids. Null ids give an empty text."""
    spark = coded.sparkSession
    bound_arrow(spark)
    shared = spark.sparkContext.broadcast(tokenizer_json(path))
    coded = coded.drop(out).withColumn(ids, F.coalesce(F.col(ids).cast("array<int>"), F.array().cast("array<int>")))
    schema = T.StructType([*coded.schema.fields, T.StructField(out, T.StringType())])

    def run(batches):
        decoder = worker_decoder(shared.value)
        for batch in batches:
            lists = batch.column(ids)
            bounds = lists.offsets.to_numpy().astype(np.int64)
            flat = lists.values.slice(bounds[0], bounds[-1] - bounds[0]).to_numpy(zero_copy_only=False)
            texts = list(decoder.texts(flat, bounds - bounds[0]))
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(texts, pa.string())], [*batch.schema.names, out])

    return coded.mapInArrow(lean(run), schema)


def round_trip_digest(docs: DataFrame, path: str, text: str = "text") -> DataFrame:
    """Per row of ``docs``: n_tokens, ids_sha256, decoded_sha256 beside doc_id.

    Encodes and decodes as :func:`encode` and :func:`decode` do, in one pass over the texts.
    """

    def make(spec):
        decoder = worker_decoder(spec)

        def sha(raw) -> str:
            return hashlib.sha256(raw).hexdigest()

        def step(ids, bounds):
            listed = [sha(x[:-1]) for x in decoder.listed(ids, bounds)]
            texts = [sha(t.encode()) for t in decoder.texts(ids, bounds)]
            return pa.array(np.diff(bounds), pa.int64()), pa.array(listed, pa.string()), pa.array(texts, pa.string())

        return step

    kinds = [T.StructField("n_tokens", T.LongType()), T.StructField("ids_sha256", T.StringType()), T.StructField("decoded_sha256", T.StringType())]
    return _coded(docs, path, text, ["doc_id"], kinds, make)
