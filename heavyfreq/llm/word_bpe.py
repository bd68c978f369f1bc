"""Subword encoding through a table of distinct words.

No subword of the vocabulary used here goes on after white space, nor from an
ASCII letter to an ASCII digit or mark, so a text's ids are the ids of such
pieces ("words") one after another.  Texts are cut in chunks.  A chunk sends its
distinct words to hash ranges, each of which holds its part of the table of all
distinct words, encodes every one of them once, and answers every chunk with the
ids of its words; the chunk joins them back by position.  No table is sent to
all tasks but that of the vocabulary's pieces, through which ids are decoded.
"""

from __future__ import annotations

import os
from collections.abc import Iterator
from operator import itemgetter

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import BinaryType, LongType, StringType, StructField, StructType

from .bytetext import LOWER, U64, Words, byte_class, hash_ranges, mix, raw, slices, split
from .packing import pack, unpack
from .shared import parts, small_batches

#: Space, tab, line feed and carriage return are white space to every tokenizer; other characters stay inside words.
BLANK_FREE = byte_class([(0x20, 0x20), (0x09, 0x0A), (0x0D, 0x0D)])
#: Bytes of text of a chunk, about (one text at least), and of the texts whose words meet in one hash range.
CHUNK_BYTES = 4 << 20
RANGE_BYTES = 16 << 20
#: Words that the tokenizer takes at once: what it returns is large.
AT_ONCE = 1_000
_LETTER = np.zeros(256, dtype=bool)
_LETTER[65:91] = _LETTER[97:123] = True
#: In place of a hash range's number: what a chunk keeps.
_OWN = -1


def pieces_of(body: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, Words]:
    """The texts' bytes, lower-cased where that cannot matter, and their words.

    A letter before a non-ASCII character keeps its case: composition with an
    accent comes before lower-casing in the tokenizer. Texts with "<|" are cut
    at white space only and keep their case, as special tokens do.
    """
    n = len(body)
    if not n:
        return body, split(body, offsets, BLANK_FREE)
    after = np.append(body[1:], np.uint8(0))
    letter = _LETTER[body]
    special = np.flatnonzero((body == 60) & (after == 124))
    plain = np.ones(n, dtype=bool)
    for i in np.unique(np.searchsorted(offsets, special, side="right") - 1).tolist():
        plain[offsets[i] : offsets[i + 1]] = False
    low = np.where(letter & plain & (after < 128), LOWER[body], body)
    on = BLANK_FREE[low]
    edge = offsets[(offsets > 0) & (offsets < n)]
    goes_on = np.zeros(n, dtype=bool)  # the byte before belongs to the same word
    goes_on[1:] = on[:-1] & on[1:] & ~(letter[:-1] & plain[:-1] & (low[1:] < 128) & ~letter[1:])
    goes_on[edge] = False
    start = np.flatnonzero(on & ~goes_on)
    stop = np.flatnonzero(on & ~np.append(goes_on[1:], False)) + 1
    first = np.searchsorted(start, offsets)
    text = np.repeat(np.arange(len(offsets) - 1), np.diff(first))
    return low, Words(start, stop, text, hash_ranges(low, start, stop), first)


def _pick(data: np.ndarray, start: np.ndarray, size: np.ndarray) -> np.ndarray:
    """The cells of each range [start, start + size), one range after another."""
    end = np.cumsum(size)
    return data[np.repeat(start - (end - size), size) + np.arange(int(end[-1]) if len(end) else 0)]


def chunks(batches: Iterator[pa.RecordBatch], column: str, limit: int) -> Iterator[pa.RecordBatch]:
    """Rows whose texts hold about ``limit`` bytes, gathered from smaller batches and cut from larger ones."""
    held, size = [], 0
    for big in batches:
        for b in slices(big, column, limit):
            held.append(b)
            size += b.column(column).nbytes
            if size >= limit:
                yield pa.Table.from_batches(held).combine_chunks().to_batches()[0]
                held, size = [], 0
    if held:
        yield pa.Table.from_batches(held).combine_chunks().to_batches()[0]


def _cut(ranges: int, chunk_bytes: int, own: bool):
    """Each chunk's distinct words by hash range, or what the chunk keeps."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part = TaskContext.get().partitionId()
        for seq, b in enumerate(chunks(batches, "text", chunk_bytes)):
            chunk = int(mix(np.array([part << 32 | seq], dtype=U64))[0] >> U64(1))
            body, w = pieces_of(*raw(b.column("text")))
            if own:
                names, which, times = np.unique(w.hash, return_inverse=True, return_counts=True)
                # words are numbered from the most frequent one on: small numbers pack well
                order = np.argsort(-times, kind="stable").astype(np.int32)
                number = np.empty(len(order), dtype=np.int32)
                number[order] = np.arange(len(order), dtype=np.int32)
                rows = [(_OWN, pack(order, np.diff(w.first).astype(np.uint32), number[which.reshape(-1)]))]
                docs = pa.ListArray.from_arrays(pa.array([0, b.num_rows], pa.int32()), b.column("_row"))
            else:
                names, head = np.unique(w.hash, return_index=True)
                start, size = w.start[head], (w.stop - w.start)[head]
                edge = np.searchsorted(((names >> U64(32)) * U64(ranges)) >> U64(32), np.arange(ranges + 1, dtype=U64)).tolist()
                rows = [(r, pack(size[x:y].astype(np.uint32), _pick(body, start[x:y], size[x:y]))) for r, (x, y) in enumerate(zip(edge[:-1], edge[1:], strict=True)) if x < y]
                docs = pa.ListArray.from_arrays(pa.array([0] * (len(rows) + 1), pa.int32()), b.column("_row").slice(0, 0))
            yield pa.RecordBatch.from_arrays([pa.array([x[0] for x in rows], pa.int64()), pa.array([chunk] * len(rows), pa.int64()), pa.array([x[1] for x in rows], pa.binary()), docs], ["key", "chunk", "cell", "rows"])

    return run


def _tokenizer(text: str):
    # a task has one core; further threads would only hold memory of their own
    os.environ["TOKENIZERS_PARALLELISM"] = "false"
    from tokenizers import Tokenizer

    tok = Tokenizer.from_str(text)
    tok.no_truncation()
    tok.no_padding()
    return tok


def _encode(tokenizer):
    """One hash range: each distinct word is encoded once, and every chunk gets number and ids of its words, in its own order."""
    held: dict = {}

    def run(key: tuple, table: pa.Table) -> pa.Table:
        if "tok" not in held:
            held["tok"] = _tokenizer(tokenizer.value)
        got = [unpack(c) for c in table.column("cell").to_pylist()]
        body = np.concatenate([g[1] for g in got])
        size = np.concatenate([g[0] for g in got]).astype(np.int64)
        stop = np.cumsum(size)
        _, head, which = np.unique(hash_ranges(body, stop - size, stop), return_index=True, return_inverse=True)
        which, data = which.reshape(-1), body.tobytes()
        begin, end = (stop - size)[head].tolist(), stop[head].tolist()
        ids, many = [], np.empty(len(head), dtype=np.int64)
        for i in range(0, len(head), AT_ONCE):
            words = [data[x:y].decode("utf-8", "replace") for x, y in zip(begin[i : i + AT_ONCE], end[i : i + AT_ONCE], strict=True)]
            found = [e.ids for e in held["tok"].encode_batch(words, add_special_tokens=False)]
            many[i : i + len(found)] = [len(x) for x in found]
            ids.append(np.array([x for f in found for x in f], dtype=np.uint32))
        flat, first = np.concatenate(ids), np.cumsum(many) - many
        cells, at = [], 0
        for g in got:
            mine = which[at : at + len(g[0])]
            cells.append(pack(many[mine].astype(np.uint32), _pick(flat, first[mine], many[mine])))
            at += len(g[0])
        return table.set_column(table.schema.get_field_index("cell"), "cell", pa.array(cells, pa.binary()))

    return run


def _assemble(tokenizer, decode: bool):
    """One chunk: ids by position from the answers of all ranges, and the pieces that they stand for."""
    held: dict = {}

    def run(key: tuple, table: pa.Table) -> pa.Table:
        if decode and "pieces" not in held:
            tok = _tokenizer(tokenizer.value)
            named = [tok.id_to_token(i) for i in range(tok.get_vocab_size(with_added_tokens=True))]
            held["pieces"] = [(x or "").encode() for x in named]
        where = table.column("key").to_numpy()
        own = int(np.flatnonzero(where == _OWN)[0])
        order, words, number = unpack(table.column("cell")[own].as_py())
        got = [unpack(table.column("cell")[i].as_py()) for _, i in sorted((int(where[i]), i) for i in np.flatnonzero(where != _OWN).tolist())]
        many = np.concatenate([g[0] for g in got]).astype(np.int64) if got else np.zeros(0, np.int64)
        flat = np.concatenate([g[1] for g in got]) if got else np.zeros(0, np.uint32)
        if len(many) != len(order):
            raise RuntimeError("a chunk met other texts than when its words were sent: read the input from files or a table")
        first, at = np.cumsum(many) - many, order[number]
        size = many[at]
        ids = _pick(flat, first[at], size).astype("<u4")
        edge = np.concatenate(([0], np.cumsum(size)))[np.concatenate(([0], np.cumsum(words, dtype=np.int64)))]
        cells = [ids[x:y] for x, y in zip(edge[:-1].tolist(), edge[1:].tolist(), strict=True)]
        out = {"_row": table.column("rows").chunk(0)[own].values if table.column("rows").num_chunks == 1 else table.column("rows")[own].values}
        out |= {"n_tokens": pa.array(np.diff(edge), pa.int64()), "ids": pa.array([c.tobytes() for c in cells], pa.binary())}
        if decode:
            pieces = held["pieces"]
            texts = [b" ".join(itemgetter(*c.tolist())(pieces)) if len(c) > 1 else (pieces[int(c[0])] if len(c) else b"") for c in cells]
            out["decoded"] = pa.array(texts, pa.binary()).cast(pa.string())
        return pa.table(out)

    return run


def encode_texts(docs: DataFrame, tokenizer_path: str, decode: bool = True, chunk_bytes: int = CHUNK_BYTES, range_bytes: int = RANGE_BYTES) -> DataFrame:
    """``docs`` without ``text``, with ``n_tokens`` long, ``ids`` (little-endian unsigned 32-bit) and, if asked, ``decoded``.

    Ids equal those of the tokenizer on the whole text without added special
    tokens; decoding joins the ids' pieces by one space. A null or blank text
    has no ids and decodes to an empty text; an empty table gives an empty
    result; rows that repeat are encoded alike; a text longer than
    ``chunk_bytes`` is a chunk of its own. Columns of ``docs`` named like an
    output column are replaced, its other columns stay. The tokenizer must end
    subwords at white space (its pieces are joined by spaces). The input must be
    read from files or a table, so that a lost task meets the same chunks again.
    """
    spark = docs.sparkSession
    small_batches(spark)
    with open(tokenizer_path, encoding="utf-8") as f:
        tokenizer = spark.sparkContext.broadcast(f.read())
    kept = [c for c in docs.columns if c not in ("text", "n_tokens", "ids", "decoded")]
    rows = docs.select(F.struct(F.lit(0).alias("_"), *[F.col(f"`{c}`").alias(f"c{i}") for i, c in enumerate(kept)]).alias("_row"), F.col("text").cast("string").alias("text"))
    size = rows.agg(F.coalesce(F.sum(F.octet_length("text")), F.lit(0))).first()[0]
    ranges = max(2 * parts(spark), -(-int(size) // range_bytes))
    row = rows.schema["_row"]
    listed = rows.select(F.array("_row").alias("rows")).schema["rows"]
    cells = StructType([StructField("key", LongType()), StructField("chunk", LongType()), StructField("cell", BinaryType()), listed])
    asked, own = (rows.mapInArrow(_cut(ranges, chunk_bytes, own), cells) for own in (False, True))
    answered = asked.groupBy("key").applyInArrow(_encode(tokenizer), cells)
    shown = StructType([row, StructField("n_tokens", LongType()), StructField("ids", BinaryType()), *([StructField("decoded", StringType())] if decode else [])])
    # chunks are named by the number of their task, which a union leaves as it is only in its first table
    out = own.unionByName(answered).groupBy("chunk").applyInArrow(_assemble(tokenizer, decode), shown)
    return out.select(*[F.col(f"_row.c{i}").alias(c) for i, c in enumerate(kept)], *shown.names[1:])


def encoding_digests(docs: DataFrame, tokenizer_path: str) -> DataFrame:
    """``doc_id, n_tokens, ids_sha256, decoded_sha256`` per row of ``docs``."""
    coded = encode_texts(docs.select("doc_id", "text"), tokenizer_path)
    return coded.select("doc_id", "n_tokens", F.sha2("ids", 256).alias("ids_sha256"), F.sha2(F.col("decoded").cast("binary"), 256).alias("decoded_sha256"))
