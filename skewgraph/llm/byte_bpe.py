"""Byte-level BPE by recursive queries of an embedded DuckDB in each task.

Texts are cut at safe boundaries and by the split pattern into words.  The distinct new
words of a slice become rows (word, position, token); a recursive query joins
neighbouring positions to the merge table and contracts in each word the leftmost pair
of least rank, until no word has a pair.  Ids of a text are those of its words in order.
Decoding joins ids to the vocabulary and aggregates token bytes in order of position.

A word of over ``LONG_WORD`` bytes would need as many steps as it has merges, so its steps
contract all pairs whose turn cannot depend on each other.  No token is longer than L bytes,
so nothing that begins more than L positions away reaches a pair: one of least rank within L
positions on both sides is contracted as it would be later.  Of equal ranks there the
leftmost is, and all of them (of overlapping ones every second from their first) where the
token made is part of no token of lower rank, so that no lower pair can arise from it.

Null and empty texts have no ids.  One row out for each row in, repeated rows and equal or
null ids too; other columns are ignored, an empty table gives none.
"""

from __future__ import annotations

import base64
import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common

MEMO_WORDS = 500_000
SLICE_BYTES = 6 << 20
ROWS_AT_ONCE = 1 << 19
LONG_WORD = 512
MEMORY_MB = 200  # of DuckDB; a long word adds a kilobyte a letter
ENCODED = "doc_id long, n_tokens long, ids binary"

#: A row stands at g = word * 2 ** shift + position.  packed: rank of the merged token above g, so
#: the least of a word is its leftmost pair of least rank.  A step contracts the pair at the place in
#: ``best``; with hit = that place, the token behind a row is the merged one if the next row is hit,
#: and the next but one if the row itself is hit.
SHIFT = 10


def _with_best(rows: str, shift: int) -> str:
    pairs = f"select a.g, a.tok, m.ranked | a.g as packed from ({rows}) a left join merges m on m.pair = (a.tok::bigint << 20) | a.follower"
    return f"""with pairs as materialized ({pairs})
        select p.g, p.tok, b.best from pairs p join (select g >> {shift} as w, min(packed) as best from pairs group by 1) b on b.w = p.g >> {shift}"""


def _step(shift: int) -> str:
    return f"""
        select g, case when g = hit then fresh else tok end as tok,
               case when g = hit then second when next = hit then fresh else first end as follower
        from (select g, tok, best & 4294967295 as hit, (best >> 32)::int as fresh, lag(g) over behind as before, lead(g) over behind as next,
                     case when lead(g) over behind >> {shift} = g >> {shift} then lead(tok) over behind end as first,
                     case when lead(g, 2) over behind >> {shift} = g >> {shift} then lead(tok, 2) over behind end as second
              from state where best is not null window behind as (order by g))
        where before is null or before <> hit"""


CONTRACT = f"""
with recursive state(g, tok, best) as (
    ({_with_best('start', SHIFT)})
    union all
    ({_with_best(_step(SHIFT), SHIFT)})
)
select g >> {SHIFT} as w, list(tok order by g) as ids from state where best is null group by 1 order by 1
"""
#: One step of a long word: ``quiet`` marks ranks whose token is part of no token of lower rank.
LONG_STEP = """
create or replace temp table state as
with pairs as (select s.g, s.tok, (m.ranked >> 32)::int as r
               from (select g, tok, lead(tok) over (order by g) as follower from state) s left join merges m on m.pair = (s.tok::bigint << 20) | s.follower),
near as (select g, tok, r, min(r) over (order by g rows between {reach} preceding and {reach} following) as low,
                min(r) over (order by g rows between {reach} preceding and 1 preceding) as left_low, lag(r) over (order by g) as left_r from pairs),
safe as (select g, tok, r, coalesce(r = low, false) as ok, left_r, left_low from near),
runs as (select *, row_number() over (order by g) as n, ok and left_r is not distinct from r as goes_on from safe),
numbered as (select *, max(case when not goes_on then n end) over (order by g rows unbounded preceding) as start from runs),
chosen as (select n, g, tok, r, ok and case when quiet.rank is null then coalesce(left_low > r, true)
                                            else (n - start) % 2 = 0 and first_value(ok) over (partition by start order by n) end as hit
           from numbered left join quiet on quiet.rank = r)
select g, case when hit then r else tok end as tok, coalesce(bool_or(hit) over (), false) as more
from (select g, tok, r, hit, lag(hit, 1, false) over (order by g) as gone from chosen) where not gone
"""
DECODE = "select i.doc, list(v.bytes order by i.pos) as parts from ids i join vocabulary v on v.id = i.id group by i.doc order by i.doc"


def read_ranks(path: str) -> dict[bytes, int]:
    with open(path, "rb") as f:
        return {base64.b64decode(token): int(rank) for token, rank in (line.split() for line in f if line.strip())}


class Coder:
    """Encoder and decoder of one task's process, with memory bounded by its limits."""

    def __init__(self, ranks_path: str, pattern: str):
        import duckdb
        import regex

        ranks = read_ranks(ranks_path)
        self.words = regex.compile(pattern).findall
        self.single = np.full(256, -1, np.int32)
        for b in range(256):
            self.single[b] = ranks[bytes([b])]
        self.reach = max(map(len, ranks))
        self.word_ids, self.chunk_ids = common.Remembered("<u4", MEMO_WORDS), common.Remembered("<u4", MEMO_WORDS)
        self.db = duckdb.connect(config={"threads": 1, "memory_limit": f"{MEMORY_MB}MB", "temp_directory": ""})
        pairs = [(ranks[t[:i]], ranks[t[i:]], r) for t, r in ranks.items() for i in range(1, len(t)) if t[:i] in ranks and t[i:] in ranks]
        left, right, new = (np.array(c, np.int64) for c in zip(*pairs, strict=True))
        self._table("merges", pa.table([left << 20 | right, new << 32], names=["pair", "ranked"]))
        noisy = np.union1d(left[left > new], right[right > new])
        self._table("quiet", pa.table([pa.array(np.setdiff1d(np.fromiter(ranks.values(), np.int64), noisy), pa.int32())], names=["rank"]))
        self._table("vocabulary", pa.table([pa.array(list(ranks.values()), pa.int32()), pa.array(list(ranks), pa.binary())], names=["id", "bytes"]))

    def _table(self, name: str, rows: pa.Table) -> None:
        self.db.register("given", rows)
        self.db.execute(f"create or replace temp table {name} as select * from given")
        self.db.unregister("given")

    def _contract(self, words: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all words one behind the other, and the number of each one's."""
        sizes = np.fromiter(map(len, words), np.int64, len(words))
        tok = self.single[np.frombuffer(b"".join(words), np.uint8)]
        if len(words[0]) > LONG_WORD:  # given alone; a step holds some columns of eight bytes a letter
            self.db.execute(f"set memory_limit = '{MEMORY_MB + len(tok) // 1000}MB'")
            self._table("state", pa.table([np.arange(len(tok)), tok, np.ones(len(tok), bool)], names=["g", "tok", "more"]))
            while self.db.sql("select more from state limit 1").fetchall()[0][0]:
                self.db.execute(LONG_STEP.format(reach=self.reach))
            ids = self.db.sql("select tok from state order by g").fetchnumpy()["tok"]
            self.db.execute("drop table state")
            self.db.execute(f"set memory_limit = '{MEMORY_MB}MB'")
            return np.asarray(ids).astype("<u4"), np.array([len(ids)])
        ends = np.cumsum(sizes)
        g = np.repeat((np.arange(len(words)) << SHIFT) - (ends - sizes), sizes) + np.arange(ends[-1])
        follower = np.append(tok[1:], np.int32(-1))
        follower[ends - 1] = -1  # no token: joins with nothing
        self._table("start", pa.table([g, tok, follower], names=["g", "tok", "follower"]))
        ids = self.db.sql(CONTRACT).to_arrow_table().column("ids").combine_chunks()
        ids = ids.chunk(0) if isinstance(ids, pa.ChunkedArray) else ids
        return ids.flatten().to_numpy(zero_copy_only=False).astype("<u4"), np.diff(ids.offsets.to_numpy())

    def _encode_words(self, new: list[str]) -> common.Found:
        flat, sizes, batch, size = [], [], [], 0

        def flush():
            nonlocal batch, size
            if batch:
                ids, many = self._contract(batch)
                flat.append(ids)
                sizes.append(many)
            batch, size = [], 0

        for word in new:
            data = word.encode()
            if len(data) > LONG_WORD or size + len(data) > ROWS_AT_ONCE // 2:
                flush()
            batch.append(data)
            size += len(data)
            if len(data) > LONG_WORD:
                flush()
        flush()
        return new, np.concatenate(flat), np.concatenate(sizes)

    def _encode_chunks(self, new: list[str]) -> common.Found:
        split = [self.words(c) for c in new]
        coded = pa.array([w for ws in split for w in ws], pa.string()).dictionary_encode()
        flat, sizes, place = self.word_ids.look_up(coded.dictionary, self._encode_words)
        index = place[coded.indices.to_numpy()]
        return new, common.ragged(flat, sizes, index), common.per_text(sizes[index], np.fromiter(map(len, split), np.int64, len(split)))

    def encode(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all texts one behind the other, and the number of each one's."""
        pieces, many = common.safe_chunks(texts)
        if not len(pieces):
            return np.zeros(0, "<u4"), many
        coded = pieces.dictionary_encode()
        flat, sizes, place = self.chunk_ids.look_up(coded.dictionary, self._encode_chunks)
        index = place[coded.indices.to_numpy()]
        return common.ragged(flat, sizes, index), common.per_text(sizes[index], many)

    def decode(self, ids: np.ndarray, sizes: np.ndarray) -> list[bytes]:
        """Bytes of each text from ``ids``, one text's behind the other's."""
        out: list[bytes] = [b""] * len(sizes)
        ends = np.cumsum(sizes)
        at = 0
        while at < len(sizes):
            to = max(at + 1, int(np.searchsorted(ends, (ends[at - 1] if at else 0) + ROWS_AT_ONCE, side="right")))
            own = ids[ends[at] - sizes[at] : ends[to - 1]].astype(np.int32)
            given = pa.table([np.repeat(np.arange(at, to, dtype=np.int32), sizes[at:to]), np.arange(len(own), dtype=np.int32), own], names=["doc", "pos", "id"])
            at = to
            if not len(own):
                continue
            self.db.register("ids", given)
            rows = self.db.sql(DECODE).to_arrow_table()
            self.db.unregister("ids")
            docs = rows.column("doc").to_pylist()
            k = 0
            for part in rows.column("parts").chunks:
                flat = part.values
                flat_at = np.frombuffer(flat.buffers()[1], np.int64 if pa.types.is_large_binary(flat.type) else np.int32)[flat.offset : flat.offset + len(flat) + 1]
                data = memoryview(flat.buffers()[2])
                for a, b in zip(part.offsets[:-1].to_pylist(), part.offsets[1:].to_pylist(), strict=True):
                    out[docs[k]] = bytes(data[int(flat_at[a]) : int(flat_at[b])])
                    k += 1
        return out


def _coder(ranks_path: str, pattern: str) -> Coder:
    return common.resident(("bpe", ranks_path, pattern), lambda: Coder(ranks_path, pattern))


def _parts(ids: np.ndarray, sizes: np.ndarray) -> list[bytes]:
    data, ends = ids.tobytes(), (4 * np.cumsum(sizes)).tolist()
    return [data[a:b] for a, b in zip([0, *ends[:-1]], ends, strict=True)]


def _rows(docs: DataFrame) -> DataFrame:
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))


def encode(docs: DataFrame, ranks_path: str, pattern: str) -> DataFrame:
    """doc_id, n_tokens, ids (binary, little-endian unsigned 32-bit) for each row of ``docs``."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder = _coder(ranks_path, pattern)
        for whole in batches:
            for batch in common.byte_slices(whole, "text", SLICE_BYTES):
                ids, sizes = coder.encode(common.column(batch, "text"))
                yield pa.RecordBatch.from_arrays([common.column(batch, "doc_id"), pa.array(sizes, pa.int64()), pa.array(_parts(ids, sizes), pa.binary())], names=["doc_id", "n_tokens", "ids"])

    return _rows(docs).mapInArrow(run, ENCODED)


def decode(encoded: DataFrame, ranks_path: str, pattern: str) -> DataFrame:
    """doc_id, bytes (binary) for each row of ``encoded`` (doc_id, ids)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder = _coder(ranks_path, pattern)
        for whole in batches:
            for batch in common.byte_slices(whole, "ids", SLICE_BYTES):
                rows = [x or b"" for x in common.column(batch, "ids").to_pylist()]
                back = coder.decode(np.frombuffer(b"".join(rows), "<u4"), np.fromiter(map(len, rows), np.int64, len(rows)) // 4)
                yield pa.RecordBatch.from_arrays([common.column(batch, "doc_id"), pa.array(back, pa.binary())], names=["doc_id", "bytes"])

    return encoded.select("doc_id", "ids").mapInArrow(run, "doc_id long, bytes binary")


def round_trip(docs: DataFrame, ranks_path: str, pattern: str) -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256: both directions in one pass over the texts."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder = _coder(ranks_path, pattern)
        for whole in batches:
            for batch in common.byte_slices(whole, "text", SLICE_BYTES):
                ids, sizes = coder.encode(common.column(batch, "text"))
                cols = [sizes, [hashlib.sha256(x).hexdigest() for x in _parts(ids, sizes)], [hashlib.sha256(x).hexdigest() for x in coder.decode(ids, sizes)]]
                yield pa.RecordBatch.from_arrays([common.column(batch, "doc_id"), *(pa.array(c, t) for c, t in zip(cols, (pa.int64(), pa.string(), pa.string()), strict=True))], names=["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"])

    return _rows(docs).mapInArrow(run, "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string")


def of_documents(docs: DataFrame) -> DataFrame:
    from skewgraph import _tokenizer_assets

    return round_trip(docs, _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken"), _tokenizer_assets.PATTERN)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return of_documents(common.table(spark, sf_dir, "documents"))
