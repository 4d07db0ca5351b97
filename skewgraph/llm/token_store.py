"""Content-addressed token store.

Token-id streams are cut into chunks where a rolling hash of the last sixteen ids has
its low bits zero, so equal passages give equal chunks wherever they stand.  A chunk is
named by a digest of its bytes and stored once.  Files of a store, all Parquet:

``chunks/``   key, n_ids, payload (ids as little-endian unsigned integers of ``width`` bytes)
``recipes/``  part, seq, doc_id, offset (ids before it in its part), n_tokens, keys, sizes, root
``manifest/`` part, n_docs, n_tokens, root (Merkle root over the documents of the part)

Recipes are range-partitioned and sorted by doc_id (null ids first; repeated ids stay
separate rows, ordered by length and keys).  Null and empty texts hold the end id alone.
"""

from __future__ import annotations

import hashlib
import os
import zlib
from bisect import bisect_left, bisect_right
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import common

KEY_BYTES = 16
ROLL = np.uint64(0x9E3779B97F4A7C15)
MIX = np.uint64(0xBF58476D1CE4E5B9)
MIN_IDS, MAX_IDS, CUT_BITS = 64, 1024, 8
MEMO_WORDS = 1_000_000
CLOSING = "!\"#$%&()*+,./:;<=>?@\\^_`{|}~\\[\\]-"  # ASCII marks but the apostrophe, as a character class
LATIN = "^(?P<stem>[A-Za-z\u00c0-\u00d6\u00d8-\u00f6\u00f8-\u012f\u0131-\u024f]+)(?P<tail>[" + CLOSING + "]*)$"
SPACED = bytes.maketrans(b"\t\n\r", b"   ")
STAGED = "doc_id long, n_tokens long, keys binary, sizes binary, payload binary"
CHUNKS = "key binary, n_ids int, payload binary"


def _key(data: bytes) -> bytes:
    return hashlib.blake2b(data, digest_size=KEY_BYTES).digest()


def merkle_root(leaves: list[bytes]) -> bytes:
    """Root over digests; leaves and inner nodes are hashed under different prefixes."""
    level = [_key(b"\0" + x) for x in leaves] or [_key(b"\0")]
    while len(level) > 1:
        level = [_key(b"\1" + b"".join(level[i : i + 2])) for i in range(0, len(level), 2)]
    return level[0]


def cut_points(ids: np.ndarray) -> np.ndarray:
    """Positions behind which the rolling hash of sixteen ids asks for a cut."""
    h = (ids.astype(np.uint64) + np.uint64(1)) * MIX
    h ^= h >> np.uint64(29)
    power = ROLL
    for step in (1, 2, 4, 8):  # window doubles: 2, 4, 8, 16
        h[step:] = h[step:] + power * h[:-step]
        with np.errstate(over="ignore"):
            power = power * power
    return np.flatnonzero((h >> np.uint64(64 - CUT_BITS)) == 0) + 1


def chunk_sizes(n: int, cuts: list[int]) -> list[int]:
    """Sizes of the chunks of one document; ``cuts`` are ascending and relative to it."""
    sizes, start, k = [], 0, 0
    while n - start > MIN_IDS:
        k = bisect_left(cuts, start + MIN_IDS, k)
        end = min(cuts[k] if k < len(cuts) else n, start + MAX_IDS, n)
        sizes.append(end - start)
        start = end
    if start < n or not sizes:
        sizes.append(n - start)
    return sizes


class WordEncoder:
    """Ids of whole texts by a tokenizers file whose white space separates words and is
    dropped.  Distinct words of a slice are found by Arrow and encoded once each by the
    library, many to a call with a special token between them; ids of the texts are then
    gathered.  A Latin word before a run of ASCII punctuation without apostrophes is looked up apart from it, and in
    lower case where the tokenizer lower-cases: both are cuts that the split makes too."""

    def __init__(self, path: str, width: int):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer, self.kind = Tokenizer.from_file(path), np.dtype(f"<u{width}")
        self.memo = common.Remembered(self.kind, MEMO_WORDS)
        normal = self.tokenizer.normalizer
        self.lower = bool(normal) and normal.normalize_str("A\u00c4") == "a\u00e4"
        special = {k: t.content for k, t in self.tokenizer.get_added_tokens_decoder().items() if t.special}
        self.between = next(iter(special.items()), None)
        self.specials = tuple(special.values())
        # ids that end a word, where the model marks them
        suffix = getattr(self.tokenizer.model, "end_of_word_suffix", None)
        self.ends = None
        if suffix:
            self.ends = np.zeros(self.tokenizer.get_vocab_size(), bool)
            self.ends[[i for t, i in self.tokenizer.get_vocab().items() if t.endswith(suffix)]] = True

    def _encode_new(self, words: list[str]) -> common.Found:
        """``words`` in some order, their ids one behind the other, and how many are each word's.

        Words of letters are encoded as lines of words, cut behind the ids that end a word;
        others between special tokens; those that hold one of these strings by themselves."""
        done: list[str] = []
        flat: list[np.ndarray] = []
        sizes: list[np.ndarray] = []
        letters = [w for w in words if w.isalpha()] if self.ends is not None else []
        rest = [w for w in words if not w.isalpha()] if letters else words
        rest += self._lines(letters, " ", lambda ids: self.ends[ids], False, (done, flat, sizes))
        if self.between:
            mark, text = self.between
            plain = [w for w in rest if not any(x in w for x in self.specials)]
            rest = [w for w in rest if any(x in w for x in self.specials)]
            rest += self._lines(plain, text, lambda ids: ids == mark, True, (done, flat, sizes))
        for w in rest:
            done.append(w)
            flat.append(np.array(self.tokenizer.encode(w, add_special_tokens=False).ids, self.kind))
            sizes.append(np.array([len(flat[-1])]))
        empty = np.zeros(0, np.int64)
        return done, np.concatenate([empty.astype(self.kind), *flat]), np.concatenate([empty, *sizes])

    def _lines(self, words: list[str], between: str, cut, apart: bool, out: tuple) -> list[str]:
        """Adds to ``out`` the ids of ``words`` encoded 200 to a line, where ``cut`` marks the
        ends of words (``apart``: marks that are not theirs); returns words of lines that
        didn't come apart into as many."""
        rest = []
        done, flat, sizes = out
        for i in range(0, len(words), 50_000):
            parts = [words[k : k + 200] for k in range(i, min(i + 50_000, len(words)), 200)]
            for own, e in zip(parts, self.tokenizer.encode_batch_fast([between.join(x) + between * apart for x in parts], add_special_tokens=False), strict=True):
                ids = np.array(e.ids, self.kind)
                marks = cut(ids)
                ends = np.flatnonzero(marks) + 1
                if len(ends) != len(own) or (len(ends) and ends[-1] != len(ids)):
                    rest += own
                    continue
                done += own
                sizes.append(np.diff(ends, prepend=0) - apart)
                flat.append(ids[~marks] if apart else ids)
        return rest

    def encode(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all texts in one array, and the number of each text's."""
        lists = pc.split_pattern(_one_space(pc.fill_null(texts, "")), " ")
        coded = lists.flatten().dictionary_encode()
        parts = pc.extract_regex(coded.dictionary, LATIN)  # null where the word is no such one
        stems = pc.struct_field(parts, 0)
        stems = pc.coalesce(pc.utf8_lower(stems) if self.lower else stems, coded.dictionary).dictionary_encode()
        tails = pc.fill_null(pc.struct_field(parts, 1), "").dictionary_encode()
        names = pa.concat_arrays([stems.dictionary, tails.dictionary]).dictionary_encode()  # a tail may be a stem too
        flat, sizes, place = self.memo.look_up(names.dictionary, self._encode_new)
        place = place[names.indices.to_numpy()]
        # ids of each distinct word from those of its two pieces, then of each text from its words
        two = np.stack([place[stems.indices.to_numpy()], place[tails.indices.to_numpy() + len(stems.dictionary)]], 1)
        flat, sizes = common.ragged(flat, sizes, two.ravel()), sizes[two].sum(1)
        index = coded.indices.to_numpy()
        ids, ends = common.ragged(flat, sizes, index), np.cumsum(sizes[index])
        marks = lists.offsets.to_numpy()
        upto = np.concatenate([[0], ends])[marks - marks[0]]
        return ids, np.diff(upto)


def _one_space(text: pa.Array) -> pa.Array:
    """Tabs and line ends as spaces: single bytes that no other character's bytes hold."""
    valid, offsets, data = text.buffers()
    if not data:
        return text
    return pa.StringArray.from_buffers(len(text), offsets, pa.py_buffer(data.to_pybytes().translate(SPACED)), valid, 0, text.offset)


def _staged(path: str, end_id: int, width: int):
    kind = f"<u{width}"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder, end = common.resident(("words", path, width), lambda: WordEncoder(path, width)), np.array([end_id], kind).tobytes()
        for whole in batches:
            for batch in common.byte_slices(whole, "text", 16 << 20):
                plain, counts = encoder.encode(common.column(batch, "text"))
                data, upto = plain.tobytes(), (np.cumsum(counts) * width).tolist()
                docs = [data[a:b] + end for a, b in zip([0, *upto[:-1]], upto, strict=True)]
                ids = np.frombuffer(b"".join(docs), kind)
                cuts, at = cut_points(ids).tolist(), 0
                keys, sizes, counts = [], [], []
                for data in docs:
                    n = len(data) // width
                    lo, hi = bisect_right(cuts, at), bisect_right(cuts, at + n)
                    own, start, names = chunk_sizes(n, [c - at for c in cuts[lo:hi]]), 0, []
                    for size in own:
                        names.append(_key(data[start * width : (start + size) * width]))
                        start += size
                    keys.append(b"".join(names))
                    sizes.append(np.array(own, "<u4").tobytes())
                    counts.append(n)
                    at += n
                yield pa.RecordBatch.from_arrays(
                    [common.column(batch, "doc_id"), pa.array(counts, pa.int64()), pa.array(keys, pa.binary()), pa.array(sizes, pa.binary()), pa.array(docs, pa.binary())],
                    names=["doc_id", "n_tokens", "keys", "sizes", "payload"],
                )

    return run


def _split_chunks(width: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            seen: dict[bytes, tuple[int, bytes]] = {}
            for keys, sizes, payload in zip(*(common.column(batch, c).to_pylist() for c in ("keys", "sizes", "payload")), strict=True):
                at = 0
                for k, n in enumerate(np.frombuffer(sizes, "<u4").tolist()):
                    seen.setdefault(keys[k * KEY_BYTES : (k + 1) * KEY_BYTES], (n, payload[at : at + n * width]))
                    at += n * width
            yield pa.RecordBatch.from_arrays(
                [pa.array(list(seen), pa.binary()), pa.array([v[0] for v in seen.values()], pa.int32()), pa.array([v[1] for v in seen.values()], pa.binary())],
                names=["key", "n_ids", "payload"],
            )

    return run


def _first_of_key(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Of rows sorted by key, the first of each key."""
    last = None
    for batch in batches:
        keep = []
        for key in common.column(batch, "key").to_pylist():
            keep.append(key != last)
            last = key
        yield batch.filter(pa.array(keep, pa.bool_()))


def _recipes(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Adds to sorted recipes their number and offset within the part, and Merkle roots."""
    seq = offset = 0
    for batch in batches:
        n = batch.num_rows
        tokens = common.column(batch, "n_tokens").to_numpy()
        roots = [merkle_root([k[i : i + KEY_BYTES] for i in range(0, len(k), KEY_BYTES)]) for k in common.column(batch, "keys").to_pylist()]
        before = offset + np.concatenate([[0], np.cumsum(tokens)[:-1]]) if n else np.zeros(0)
        yield pa.RecordBatch.from_arrays(
            [common.column(batch, "doc_id"), pa.array(np.arange(seq, seq + n), pa.int64()), pa.array(before.astype(np.int64)), common.column(batch, "n_tokens"), common.column(batch, "keys"), common.column(batch, "sizes"), pa.array(roots, pa.binary())],
            names=["doc_id", "seq", "offset", "n_tokens", "keys", "sizes", "root"],
        )
        seq, offset = seq + n, offset + int(tokens.sum())


def _manifest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """One row for each part, from rows sorted by part and seq: a streaming Merkle root
    that keeps one pending digest a level."""
    part, stack, docs, tokens, out = None, [], 0, 0, []

    def close():
        node = None
        for level in stack:
            if level is not None:
                node = level if node is None else _key(b"\1" + level + node)
        out.append((part, docs, tokens, node))

    for batch in batches:
        for p, n, root in zip(*(common.column(batch, c).to_pylist() for c in ("part", "n_tokens", "root")), strict=True):
            if p != part:
                if part is not None:
                    close()
                part, stack, docs, tokens = p, [], 0, 0
            node, k = _key(b"\0" + root), 0
            while k < len(stack) and stack[k] is not None:
                node, stack[k], k = _key(b"\1" + stack[k] + node), None, k + 1
            if k == len(stack):
                stack.append(None)
            stack[k] = node
            docs, tokens = docs + 1, tokens + n
    if part is not None:
        close()
    if out:
        yield pa.RecordBatch.from_arrays([pa.array(list(c), t) for c, t in zip(zip(*out, strict=True), (pa.int32(), pa.int64(), pa.int64(), pa.binary()), strict=True)], names=["part", "n_docs", "n_tokens", "root"])


MANIFEST = "part int, n_docs long, n_tokens long, root binary"


def _roots_from_keys(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Roots of documents from the keys of their chunks, token numbers from the chunks' sizes."""
    for batch in batches:
        roots = [merkle_root([k[i : i + KEY_BYTES] for i in range(0, len(k), KEY_BYTES)]) for k in common.column(batch, "keys").to_pylist()]
        tokens = [int(np.frombuffer(x, "<u4").sum()) for x in common.column(batch, "sizes").to_pylist()]
        yield pa.RecordBatch.from_arrays([common.column(batch, "part"), common.column(batch, "seq"), pa.array(tokens, pa.int64()), pa.array(roots, pa.binary())], names=["part", "seq", "n_tokens", "root"])


def _manifest_of(rows: DataFrame, parts: int) -> DataFrame:
    return rows.repartition(parts, "part").sortWithinPartitions("part", "seq").mapInArrow(_manifest, MANIFEST)


def write_store(docs: DataFrame, path: str, tokenizer: str, end_id: int, width: int = 2) -> None:
    """Encodes ``docs`` (doc_id, text; other columns are ignored) and writes a store at ``path``.

    The texts are encoded once, into a staging table in the shared folder; chunks and
    recipes are then derived from their own columns of it."""
    spark = docs.sparkSession
    parts = common.partitions(spark)
    with common.Scratch(spark, "token-staging") as scratch:
        staged = scratch.write(docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(_staged(tokenizer, end_id, width), STAGED), "ids")
        chunks = staged.select("keys", "sizes", "payload").mapInArrow(_split_chunks(width), CHUNKS)
        chunks.repartition(parts, "key").sortWithinPartitions("key").mapInArrow(_first_of_key, CHUNKS).write.option("compression", "zstd").parquet(f"{path}/chunks")
        recipes = staged.select("doc_id", "n_tokens", "keys", "sizes").repartitionByRange(parts, "doc_id", "n_tokens", "keys")
        recipes = recipes.sortWithinPartitions("doc_id", "n_tokens", "keys").mapInArrow(_recipes, "doc_id long, seq long, offset long, n_tokens long, keys binary, sizes binary, root binary")
        recipes.withColumn("part", F.spark_partition_id()).write.option("compression", "zstd").parquet(f"{path}/recipes")
    _manifest_of(spark.read.parquet(f"{path}/recipes").select("part", "seq", "n_tokens", "root"), parts).write.parquet(f"{path}/manifest")


def _checked_digests(width: int):
    """Of each stored chunk, the crc32 of its ids as unsigned 32-bit integers and their
    number; raises if its bytes do not give its key."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            crcs, many = [], []
            for key, payload in zip(common.column(batch, "key").to_pylist(), common.column(batch, "payload").to_pylist(), strict=True):
                if _key(payload) != key:
                    raise ValueError(f"chunk {key.hex()} is damaged")
                crcs.append(zlib.crc32(np.frombuffer(payload, f"<u{width}").astype("<u4").tobytes()))
                many.append(len(payload) // width)
            yield pa.RecordBatch.from_arrays([common.column(batch, "key"), pa.array(crcs, pa.int64()), pa.array(many, pa.int32())], names=["key", "crc", "stored"])

    return run


def _recipe_steps(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        cols = {c: common.column(batch, c).to_pylist() for c in ("part", "seq", "keys", "sizes")}
        out: list[list] = [[], [], [], [], []]
        for part, seq, keys, sizes in zip(*cols.values(), strict=True):
            n = np.frombuffer(sizes, "<u4").tolist()
            out[0] += [part] * len(n)
            out[1] += [seq] * len(n)
            out[2] += range(len(n))
            out[3] += [keys[i * KEY_BYTES : (i + 1) * KEY_BYTES] for i in range(len(n))]
            out[4] += n
        yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(out, (pa.int32(), pa.int64(), pa.int32(), pa.binary(), pa.int32()), strict=True)], names=["part", "seq", "ord", "key", "n"])


def _joined_crcs(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """crc32 and number of ids of each document from those of its chunks in order: a checksum
    is linear, so that of a concatenation follows from both parts' and the second's length."""
    zeros, plain = bytes(4 * MAX_IDS), {}
    now, crc, total = None, 0, 0
    kinds = (pa.int32(), pa.int64(), pa.int64(), pa.int64())

    def rows(done):
        return pa.RecordBatch.from_arrays([pa.array([d[i] for d in done], t) for i, t in enumerate(kinds)], names=["part", "seq", "ids_crc32", "n_read"])

    for batch in batches:
        done: list[tuple] = []
        for part, seq, n, stored, piece in zip(*(common.column(batch, c).to_pylist() for c in ("part", "seq", "n", "stored", "crc")), strict=True):
            if n != stored:  # null where there is no such chunk
                raise ValueError(f"a chunk of document {seq} in part {part} is missing or of another size")
            if (part, seq) != now:
                if now is not None:
                    done.append((*now, crc, total))
                now, crc, total = (part, seq), piece, n
            else:
                pad = memoryview(zeros)[: 4 * n]
                if n not in plain:
                    plain[n] = zlib.crc32(pad)
                crc, total = zlib.crc32(pad, crc) ^ plain[n] ^ piece, total + n
        yield rows(done)
    if now is not None:
        yield rows([(*now, crc, total)])


def part_offsets(manifest: DataFrame) -> DataFrame:
    """part, before: ids of all earlier parts.  One row a file part, so one task does it."""
    w = Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    return manifest.select("part", F.coalesce(F.sum("n_tokens").over(w), F.lit(0)).alias("before"))


def read_digests(spark: SparkSession, path: str, width: int = 2) -> DataFrame:
    """doc_id, start, n_tokens, ids_crc32, n_chunks, root of every document, from the files.

    Roots are rebuilt from keys up to the manifest first, and every chunk is held against its
    key: a damaged file raises.  Chunk bytes stay where they are read: their checksums travel
    and are combined."""
    parts = common.partitions(spark)
    damaged = [r["part"] for r in verify_store(spark, path).where("not ok").limit(10).collect()]
    if damaged:
        raise ValueError(f"recipes of parts {damaged} do not give the manifest's roots")
    recipes = spark.read.parquet(f"{path}/recipes")
    stored = spark.read.parquet(f"{path}/chunks").select("key", "payload").mapInArrow(_checked_digests(width), "key binary, crc long, stored int")
    steps = recipes.select("part", "seq", "keys", "sizes").mapInArrow(_recipe_steps, "part int, seq long, ord int, key binary, n int")
    joined = steps.join(stored, "key", "left").select("part", "seq", "ord", "n", "stored", "crc")
    crcs = joined.repartition(parts, "part", "seq").sortWithinPartitions("part", "seq", "ord").mapInArrow(_joined_crcs, "part int, seq long, ids_crc32 long, n_read long")
    starts = F.broadcast(part_offsets(spark.read.parquet(f"{path}/manifest")))  # one row a part
    return (
        recipes.select("part", "seq", "doc_id", "offset", F.expr(f"octet_length(keys) div {KEY_BYTES}").alias("n_chunks"), F.hex("root").alias("root"))
        .join(crcs, ["part", "seq"], "left")
        .join(starts, "part")
        .select("doc_id", (F.col("before") + F.col("offset")).alias("start"), F.col("n_read").alias("n_tokens"), "ids_crc32", "n_chunks", "root")
    )


def read_documents(spark: SparkSession, path: str, width: int = 2) -> DataFrame:
    """doc_id, ids (array<int>) rebuilt from the chunks."""
    steps = spark.read.parquet(f"{path}/recipes").select("doc_id", "part", "seq", "keys", "sizes")
    ids = steps.select("part", "seq", "keys", "sizes").mapInArrow(_recipe_steps, "part int, seq long, ord int, key binary, n int")
    ids = ids.join(spark.read.parquet(f"{path}/chunks").select("key", "payload"), "key", "left")
    whole = ids.groupBy("part", "seq").agg(F.array_sort(F.collect_list(F.struct("ord", "payload"))).alias("chunks"))

    def unpack(batches):
        for batch in batches:
            rows = [np.frombuffer(b"".join(c["payload"] for c in chunks), f"<u{width}").astype(np.int32) for chunks in common.column(batch, "chunks").to_pylist()]
            yield pa.RecordBatch.from_arrays([common.column(batch, "doc_id"), pa.array(rows, pa.list_(pa.int32()))], names=["doc_id", "ids"])

    return steps.select("doc_id", "part", "seq").join(whole, ["part", "seq"]).select("doc_id", "chunks").mapInArrow(unpack, "doc_id long, ids array<int>")


def verify_store(spark: SparkSession, path: str) -> DataFrame:
    """part, ok: whether tokens and Merkle root rebuilt from the recipes' keys and sizes equal
    the manifest's; a part that only one of the two has is not ok."""
    rows = spark.read.parquet(f"{path}/recipes").select("part", "seq", "keys", "sizes").mapInArrow(_roots_from_keys, "part int, seq long, n_tokens long, root binary")
    again = _manifest_of(rows, common.partitions(spark)).select(F.col("part").alias("p"), *[F.col(c).alias(f"{c}_2") for c in ("n_docs", "n_tokens", "root")])
    given = spark.read.parquet(f"{path}/manifest")
    same = [F.col(c).eqNullSafe(F.col(f"{c}_2")) for c in ("n_docs", "n_tokens", "root")]
    return given.join(again, F.col("part") == F.col("p"), "full").select(F.coalesce("part", "p").alias("part"), (same[0] & same[1] & same[2]).alias("ok"))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Writes and reads back a store of all documents, ids ending with 2.  The digests are
    written, and the store is removed from the shared folder."""
    from skewgraph import _tokenizer_assets

    scratch = common.Scratch(spark, "token-digests")
    path = f"{scratch.root}/store"
    write_store(common.table(spark, sf_dir, "documents"), path, _tokenizer_assets.path("word_bpe_49k.json"), end_id=2)
    digests = scratch.write(read_digests(spark, path), "digests", keep=True)
    common.delete(spark, path)
    return digests
