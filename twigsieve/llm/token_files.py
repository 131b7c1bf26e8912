"""Token-ID output in patched frame-of-reference blocks, and its reader.

A *shard* is one binary value (little-endian) holding the token ids of consecutive documents:

    magic 'PFR1' | u32 documents | u32 blocks | u64 tokens
    documents x i64 doc_id | documents bytes, 1 if the id is null | documents x u32 token count
    blocks x u32 offset of the block in the body          (the index of block starts)
    body: per block  u32 minimum | u16 values | u8 width | u8 unused | u16 exceptions | u16 unused |
          packed low bits (values x width, LSB first, padded to 4 bytes) |
          exceptions x u16 position | exceptions x u32 high part (shifted right by width)

Within a block of BLOCK ids the block minimum is subtracted; the width is the smallest that holds the given
percentile of the differences without loss; what doesn't fit keeps its low bits in place and its high part in
the exception list. Any block can be read alone from the index.

Shards are rows of a Parquet table (part, seq, before, tokens, payload) written by Spark's own committer, so a lost
executor leaves no half-written file and any store that Spark writes is possible. Parts are ranges of doc_id.

Defined cases: null text is empty (only the end id); null doc_ids come first; rows with equal doc_id are ordered by
text; an empty table writes no shard; columns other than doc_id and text are ignored.
"""

from __future__ import annotations

import re
import struct
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from twigsieve.llm.chunks import LETTERS, PIECE, WHITE, byte_alphabet, sub_batches
from twigsieve.runtime import ship_package, tidied, worker_state

MAGIC = b"PFR1"
BLOCK = 4096
PERCENTILE = 0.95
SHARD_TOKENS = 1 << 20
MEMO_PIECES = 400_000
BATCH_CHARS = 12_000_000  # a batch looks up each distinct part once, so larger ones look up less for a text
KEPT_MEMO = 20_000  # a memo up to so many entries is always gone through
REMEMBERED_BYTES = 128  # longer stretches aren't remembered
# The key of a stretch is the stretch without its leading blank, the stretch itself if a line end opens it, or else has a
# tab before it. This takes the key of one word apart: how it opens, the word, and what stands behind it, cut as PIECE does.
WORD = f"^(?P<mark>[\t\n]?)(?P<word>[{LETTERS}]+)(?P<behind>(?:[!-@\\[-`{{-~][^{WHITE}]*)?)\\z"
WHITE_SPACE = frozenset(filter(re.compile(f"[{WHITE}]").match, map(chr, range(0x3001))))
# white space that isn't a single blank or a line end between others (two line ends may stand together, not at the end)
ODD = f"[{WHITE.replace(' ', '', 1).replace(chr(9) + '-' + chr(13), chr(9) + chr(11) + '-' + chr(13))}]|  | \n|\n |\n\n\n|\n\n\\z"
ROWS = "part int, seq int, before long, tokens long, payload binary"
BLOCK_HEAD = struct.Struct("<IHBBHH")
SHARD_HEAD = struct.Struct("<4sIIQ")


def pack_bits(v: np.ndarray, width: int) -> bytes:
    """LSB-first bit packing of values below 2**width."""
    if width == 0 or not len(v):
        return b""
    if width in (8, 16, 32):
        out = v.astype({8: "<u1", 16: "<u2", 32: "<u4"}[width]).tobytes()
    elif width < 16:  # four values fit a 64-bit word, and eight make whole bytes, width of them
        each = np.zeros((-(-len(v) // 8), 2, 4), "<u8")
        each.reshape(-1)[: len(v)] = v
        four = each[:, :, 0].copy()
        for i in range(1, 4):
            four |= each[:, :, i] << np.uint64(i * width)
        eight = np.empty_like(four)
        eight[:, 0] = four[:, 0] | four[:, 1] << np.uint64(4 * width)
        eight[:, 1] = four[:, 1] >> np.uint64(64 - 4 * width)
        out = eight.view(np.uint8)[:, :width].tobytes()[: (len(v) * width + 7) // 8]
    else:
        bits = np.unpackbits(v.astype("<u4").view(np.uint8).reshape(-1, 4), axis=1, bitorder="little")[:, :width]
        out = np.packbits(bits.reshape(-1), bitorder="little").tobytes()
    return out + b"\0" * (-len(out) % 4)


def unpack_bits(raw: bytes, n: int, width: int) -> np.ndarray:
    if width == 0 or not n:
        return np.zeros(n, np.uint32)
    if width in (8, 16, 32):
        return np.frombuffer(raw, {8: "<u1", 16: "<u2", 32: "<u4"}[width], n).astype(np.uint32)
    if width < 16:
        eight = np.zeros((-(-n // 8), 16), np.uint8)
        body = np.zeros((len(eight), width), np.uint8)
        size = (n * width + 7) // 8
        body.reshape(-1)[:size] = np.frombuffer(raw, np.uint8, size)
        eight[:, :width] = body
        eight = eight.view("<u8")
        four = np.empty_like(eight)
        four[:, 0] = eight[:, 0]
        four[:, 1] = eight[:, 0] >> np.uint64(4 * width) | eight[:, 1] << np.uint64(64 - 4 * width)
        out = np.empty((len(four), 2, 4), np.uint32)
        for i in range(4):
            out[:, :, i] = four >> np.uint64(i * width) & np.uint64((1 << width) - 1)
        return out.reshape(-1)[:n]
    bits = np.unpackbits(np.frombuffer(raw, np.uint8), bitorder="little", count=n * width).reshape(n, width)
    full = np.zeros((n, 32), np.uint8)
    full[:, :width] = bits
    return np.packbits(full, axis=1, bitorder="little").view("<u4").reshape(n)


def packed_size(n: int, width: int) -> int:
    return (n * width + 7) // 8 + (-((n * width + 7) // 8) % 4)


def encode_block(ids: np.ndarray, percentile: float = PERCENTILE) -> bytes:
    low = int(ids.min())
    d = ids.astype(np.uint32) - np.uint32(low)
    width, most = int(d.max()).bit_length(), len(d) - int(np.ceil(percentile * len(d)))
    while width and np.count_nonzero(d >= np.uint32(1 << (width - 1))) <= most:
        width -= 1
    over = np.flatnonzero(d >> np.uint32(width)) if width < 32 else np.zeros(0, np.int64)
    body = pack_bits(d & np.uint32((1 << width) - 1) if width < 32 else d, width)
    return (
        BLOCK_HEAD.pack(low, len(d), width, 0, len(over), 0)
        + body
        + over.astype("<u2").tobytes()
        + b"\0" * (-2 * len(over) % 4)
        + (d[over] >> np.uint32(width)).astype("<u4").tobytes()
    )


def decode_block(raw: memoryview) -> np.ndarray:
    low, n, width, _, k, _ = BLOCK_HEAD.unpack_from(raw, 0)
    at = BLOCK_HEAD.size
    size = packed_size(n, width)
    d = unpack_bits(raw[at : at + size], n, width).copy()
    at += size
    if k:
        where = np.frombuffer(raw, "<u2", k, at)
        at += 2 * k + (-2 * k % 4)
        d[where] |= np.frombuffer(raw, "<u4", k, at) << np.uint32(width)
    d += np.uint32(low)
    return d


def encode_shard(doc_ids: list, ids: list[np.ndarray], block: int = BLOCK, percentile: float = PERCENTILE) -> bytes:
    flat = np.concatenate(ids) if ids else np.zeros(0, np.uint32)
    blocks = [encode_block(flat[i : i + block], percentile) for i in range(0, len(flat), block)]
    starts = np.concatenate([[0], np.cumsum([len(b) for b in blocks])])[: len(blocks)]
    return b"".join(
        [
            SHARD_HEAD.pack(MAGIC, len(doc_ids), len(blocks), len(flat)),
            np.array([0 if x is None else x for x in doc_ids], "<i8").tobytes(),
            bytes(x is None for x in doc_ids),
            np.array([len(x) for x in ids], "<u4").tobytes(),
            starts.astype("<u4").tobytes(),
            *blocks,
        ]
    )


class Shard:
    """Reader of one shard; blocks are decoded on demand."""

    def __init__(self, raw: bytes):
        self.raw = memoryview(raw)
        magic, docs, blocks, self.tokens = SHARD_HEAD.unpack_from(self.raw, 0)
        if magic != MAGIC:
            raise ValueError("not a shard of this format")
        at = SHARD_HEAD.size
        held = np.frombuffer(raw, "<i8", docs, at)
        at += 8 * docs
        nulls = np.frombuffer(raw, np.uint8, docs, at)
        at += docs
        self.doc_ids = [None if z else int(x) for x, z in zip(held, nulls)]
        self.lengths = np.frombuffer(raw, "<u4", docs, at).astype(np.int64)
        at += 4 * docs
        self.starts = np.frombuffer(raw, "<u4", blocks, at)
        self.body = at + 4 * blocks

    def block(self, i: int) -> np.ndarray:
        return decode_block(self.raw[self.body + int(self.starts[i]) :])

    def ids(self) -> np.ndarray:
        return np.concatenate([self.block(i) for i in range(len(self.starts))]) if len(self.starts) else np.zeros(0, np.uint32)


def key_of(stretch: str) -> str:
    if stretch[:1] == " " and stretch[1:2] not in WHITE_SPACE:
        return stretch[1:]
    return stretch if stretch[:1] == "\n" and stretch[1:2] not in WHITE_SPACE else "\t" + stretch


def strings(a: pa.Array) -> list[str]:
    return a.to_numpy(zero_copy_only=False).tolist()  # to_pylist takes ten times as long


def stretches_of(keys: pa.Array) -> list[str]:
    return [k[1:] if k[:1] == "\t" else k if k[:1] == "\n" else " " + k for k in strings(keys)]


class Entries:
    """Keys of stretches, all different, and their ids, as flat arrays."""

    def __init__(self, keys: pa.Array | None = None, sizes: np.ndarray | None = None, flat: np.ndarray | None = None):
        self.keys = pa.array([], pa.string()) if keys is None else keys
        self.sizes = np.zeros(0, np.int64) if sizes is None else sizes
        self.flat = np.zeros(0, "<u4") if flat is None else flat

    def __len__(self) -> int:
        return len(self.keys)

    def __contains__(self, stretch: str) -> bool:
        return pc.index(self.keys, key_of(stretch)).as_py() >= 0

    def plus(self, keys: pa.Array, sizes: np.ndarray, flat: np.ndarray) -> Entries:
        return Entries(pa.concat_arrays([self.keys, keys]), np.concatenate([self.sizes, sizes]), np.concatenate([self.flat, flat]))


def numbered(parts: list[pa.Array]) -> tuple[np.ndarray, pa.Array]:
    """The number of each string of all parts, by first appearance, and the different strings."""
    coded = pa.chunked_array(parts, pa.string()).dictionary_encode()
    if not coded.num_chunks:
        return np.zeros(0, np.int32), pa.array([], pa.string())
    return np.concatenate([c.indices.to_numpy() for c in coded.chunks]), coded.chunk(coded.num_chunks - 1).dictionary


def gathered(flat: np.ndarray, starts: np.ndarray, sizes: np.ndarray, which: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The ids of the entries `which`, in that order, and where each one's end."""
    n = sizes[which]
    ends = np.cumsum(n)
    total = int(ends[-1]) if len(ends) else 0
    kind = np.int32 if max(total, len(flat)) < 2**31 else np.int64  # of the places, the largest arrays here
    at = np.repeat((starts[which] - (ends - n)).astype(kind), n)
    at += np.arange(total, dtype=kind)
    return flat[at], ends


def even_batches(texts: list[str], most_chars: int = BATCH_CHARS) -> Iterator[tuple[int, int]]:
    """Index ranges of two thirds to one and a half times most_chars, or all if less: a small rest would go through the
    whole memo as well."""
    total = sum(map(len, texts))
    return sub_batches(texts, total // max(1, round(total / most_chars)) + 1)


class LibraryEncoder:
    """The tokenizers library over stretches between which it always cuts; a stretch, or a piece of one, is encoded once
    while remembered: what wasn't asked for in the time that half of the memo took to fill is forgotten.

    Texts with single blanks and line ends only are cut at blanks for a whole batch at once (a line end opens a part),
    and each distinct part of the batch is looked up once, all of them in one pass of Arrow's dictionary encoding, which
    what is remembered goes through first (not for a few parts, which take less time to encode again); other texts are
    cut one by one. A piece of plain letters is one pre-split word, so it goes straight to the library's model.
    """

    def __init__(self, tokenizer_json: str, most: int = MEMO_PIECES):
        import json
        import os

        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        self.tk = Tokenizer.from_str(tokenizer_json)
        self.tk.no_truncation()
        self.tk.no_padding()
        self.special = [t["content"] for t in json.loads(tokenizer_json).get("added_tokens") or []]
        self.memo = Entries()  # the younger half of what is remembered
        self.old = Entries()  # has no key of the younger one
        self.most = most
        self.stand_in = np.zeros(256, "<u2")
        for c, b in byte_alphabet().items():
            self.stand_in[b] = ord(c)
        self.stand_in[10] = 10

    def learn(self, words: list[str], rest: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all, one after another, and how many each one has. words: plain letters; rest: any other pieces."""
        tokenize, ids, sizes = self.tk.model.tokenize, [], []
        shown = self.stand_in[np.frombuffer("\n".join(words).encode(), np.uint8)].tobytes().decode("utf-16-le").split("\n")
        for p in shown[: len(words)]:
            got = [t.id for t in tokenize(p)]
            ids += got
            sizes.append(len(got))
        for at in range(0, len(rest), 20_000):
            for e in self.tk.encode_batch_fast(rest[at : at + 20_000], add_special_tokens=False):
                ids += e.ids
                sizes.append(len(e.ids))
        return np.array(ids, "<u4"), np.array(sizes, np.int64)

    def looked_up(self, parts: list[pa.Array]) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """The entry of each key in parts; the ids of all entries, and where each entry's start and how many it has."""
        few = 25 * sum(map(len, parts)) < len(self.memo) + len(self.old) - KEPT_MEMO
        if len(self.memo) > self.most // 2 and not few:
            self.memo, self.old = Entries(), self.memo
        memo, old = (Entries(), Entries()) if few else (self.memo, self.old)
        held = len(memo) + len(old)
        which, names = numbered([memo.keys, old.keys, *parts])
        which = which[held:]
        # a word with something beside it is joined from pieces: a line end or nothing, the word, what stands behind
        cut = pc.extract_regex(names[held:], WORD)
        mark, word, behind = (pc.struct_field(cut, i) for i in range(3))
        single = pc.fill_null(pc.and_(pc.equal(behind, ""), pc.not_equal(mark, "\n")), False)
        joined = pc.and_not(cut.is_valid(), single)
        mark, word, behind = (x.filter(joined) for x in (mark, word, behind))
        pieces = [
            pc.if_else(pc.equal(mark, "\n"), "\n", "\t"),
            pc.if_else(pc.equal(mark, ""), word, pc.binary_join_element_wise("\t", word, "")),
            pc.binary_join_element_wise("\t", behind, ""),
        ]
        n, joined_at = len(names), held + np.flatnonzero(joined)
        own, names = numbered([names, *pieces])
        own = own[n:].reshape(3, len(joined_at)).T.reshape(-1)
        is_word, known = np.zeros(len(names), bool), np.zeros(len(names), bool)
        is_word[own[1::3]] = True
        is_word[held + np.flatnonzero(single)] = True
        known[:held] = known[joined_at] = True
        words, rest = np.flatnonzero(~known & is_word), np.flatnonzero(~known & ~is_word)

        flat, sizes = np.concatenate([memo.flat, old.flat]), np.concatenate([memo.sizes, old.sizes, np.zeros(len(names) - held, np.int64)])
        starts = np.cumsum(sizes) - sizes

        def put(at: np.ndarray, ids: np.ndarray, n: np.ndarray) -> None:
            nonlocal flat
            sizes[at], starts[at] = n, len(flat) + np.cumsum(n) - n
            flat = np.concatenate([flat, ids])

        if len(words) or len(rest):
            put(np.append(words, rest), *self.learn(stretches_of(names.take(pa.array(words))), stretches_of(names.take(pa.array(rest)))))
        ids, ends = gathered(flat, starts, sizes, own)
        put(joined_at, ids, np.diff(ends[2::3], prepend=0))
        if not few:
            self.remember(names, np.append(which, own), flat, starts, sizes)
        return which, flat, starts, sizes

    def remember(self, names: pa.Array, asked: np.ndarray, flat: np.ndarray, starts: np.ndarray, sizes: np.ndarray) -> None:
        """New entries, and those of the older half that were asked for, go to the younger one."""
        young, held = len(self.memo), len(self.memo) + len(self.old)
        seen = np.zeros(len(names), bool)
        seen[asked] = True
        seen[held:] = pc.less_equal(pc.binary_length(names[held:]), REMEMBERED_BYTES)

        def entries(at: np.ndarray) -> tuple[pa.Array, np.ndarray, np.ndarray]:
            return names.take(pa.array(at)), sizes[at], gathered(flat, starts, sizes, at)[0]

        self.old = Entries(*entries(young + np.flatnonzero(~seen[young:held])))
        self.memo = self.memo.plus(*entries(young + np.flatnonzero(seen[young:])))

    def encode(self, texts: list[str], end: bytes = b"") -> list[np.ndarray]:
        """Ids of each text, with those of `end` behind."""
        if not texts:
            return []
        column = pa.array(texts, pa.string())
        odd, added = pc.match_substring_regex(column, ODD).to_numpy(zero_copy_only=False).astype(bool), np.zeros(len(texts), bool)
        for s in self.special:
            added |= pc.match_substring(column, s).to_numpy(zero_copy_only=False)
        odd &= ~added
        if odd.any() or added.any():
            column = pc.if_else(pa.array(odd | added), "", column)
        # a text's first part has no blank before it
        lists = pc.split_pattern(pc.replace_substring(pc.binary_join_element_wise("\t", column, ""), "\n", " \n"), " ")
        offsets = lists.offsets.to_numpy().astype(np.int64)
        parts = [lists.values, *(pa.array(list(map(key_of, PIECE.findall(texts[i]))), pa.string()) for i in np.flatnonzero(odd).tolist())]
        cut = np.cumsum([len(x) for x in parts])
        del column, lists
        which, flat, starts, sizes = self.looked_up(parts)
        # an odd text is one entry, and so is a text with an added token, which the library encodes as a whole
        ids, ends = gathered(flat, starts, sizes, which[cut[0] :])
        more = np.split(ids, np.append(0, ends)[cut[:-1] - cut[0]][1:]) if odd.any() else []
        more += [np.array(self.tk.encode(texts[i], add_special_tokens=False).ids, "<u4") for i in np.flatnonzero(added).tolist()]
        more.append(np.frombuffer(end, "<u4"))
        which = which[: cut[0]]
        which[offsets[np.append(np.flatnonzero(odd), np.flatnonzero(added))]] = len(sizes) + np.arange(len(more) - 1)
        n = np.array(list(map(len, more)), np.int64)
        starts, sizes = np.append(starts, len(flat) + np.cumsum(n) - n), np.append(sizes, n)
        which = np.insert(which, offsets[1:], len(sizes) - 1)  # the end of each text
        ids, ends = gathered(np.concatenate([flat, *more]), starts, sizes, which)
        return np.split(ids, ends[offsets[1:-1] + np.arange(len(texts) - 1)])


def write_token_files(
    docs: DataFrame, path: str, tokenizer_json: str, end_id: int = 0, parts: int | None = None, shard_tokens: int = SHARD_TOKENS
) -> None:
    """Encode every text, append end_id, and write shards in ascending doc_id order."""
    spark = docs.sparkSession
    ship_package(spark)
    held = spark.sparkContext.broadcast(tokenizer_json)  # the vocabulary file: a fixed size, not the data's

    def shards(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        enc = worker_state(("library", hash(held.value)), lambda: LibraryEncoder(held.value))
        part, seq, before, end = TaskContext.get().partitionId(), 0, 0, np.array([end_id], "<u4").tobytes()
        names, ids, size = [], [], 0

        def out():
            nonlocal seq, before, names, ids, size
            one = {"part": pa.array([part], pa.int32()), "seq": pa.array([seq], pa.int32()), "before": pa.array([before], pa.int64()), "tokens": pa.array([size], pa.int64())}
            got = pa.RecordBatch.from_pydict(one | {"payload": pa.array([encode_shard(names, ids)], pa.binary())})
            seq, before, names, ids, size = seq + 1, before + size, [], [], 0
            return got

        for b in batches:
            keys = b.column("doc_id").to_pylist()
            texts = b.column("text").to_pylist()
            for lo, hi in even_batches(texts):
                for k, x in zip(keys[lo:hi], enc.encode(texts[lo:hi], end)):
                    names.append(k)
                    ids.append(x)
                    size += len(x)
                    if size >= shard_tokens:
                        yield out()
        if names:
            yield out()

    dealt = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text"))
    dealt = (dealt.repartitionByRange(parts, "doc_id") if parts else dealt.repartitionByRange("doc_id")).sortWithinPartitions("doc_id", "text")
    dealt.mapInArrow(tidied(shards, keeps=True), ROWS).write.parquet(path)


def read_token_files(spark: SparkSession, path: str) -> DataFrame:
    """doc_id, start, n_tokens, ids_crc32 of every document, decoded from the shards at path.

    The start of each part is a running sum over the parts' token counts: one number per part (a task of the writer)
    comes to the driver. A shard holds the tokens before it in its part.
    """
    ship_package(spark)
    rows = spark.read.schema(ROWS).parquet(path)
    before, at = {}, 0
    for r in rows.groupBy("part").agg(F.sum("tokens").alias("n")).orderBy("part").collect():
        before[r["part"]] = at
        at += r["n"]
    starts = spark.sparkContext.broadcast(before)

    def documents(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for part, ahead, raw in zip(b.column("part").to_pylist(), b.column("before").to_pylist(), b.column("payload")):
                s = Shard(raw.as_py())
                ids = s.ids()
                ends = np.cumsum(s.lengths)
                begins = ends - s.lengths
                first = starts.value[part] + ahead
                yield pa.RecordBatch.from_pydict(
                    {
                        "doc_id": pa.array(s.doc_ids, pa.int64()),
                        "start": pa.array(begins + first, pa.int64()),
                        "n_tokens": pa.array(s.lengths, pa.int64()),
                        "ids_crc32": pa.array([zlib.crc32(ids[i:j]) for i, j in zip(begins, ends)], pa.int64()),
                    }
                )

    return rows.select("part", "before", "payload").mapInArrow(tidied(documents, keeps=True), "doc_id long, start long, n_tokens long, ids_crc32 long")
