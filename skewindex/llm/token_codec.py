"""Byte-level BPE encoding and decoding by a global shuffle of distinct words.

1. Each task groups the documents that it scans into blocks of bounded size. A block splits its
   texts into pre-tokens and keeps, for each document, the pre-tokens in order as numbers into
   the block's list of distinct words; position in that array is the position in the text. No
   text is shuffled, only these numbers.
2. The distinct words go to shards by hash (one compressed piece per block and shard). A shard
   encodes each distinct word once, whatever number of blocks sent it, and returns the ids.
3. The pieces meet their block again (a join on the block), and every document's ids are
   gathered by position.

Decoding joins the token-byte table (its size is that of the vocabulary file, fixed) to the ids.

Defined results: a null text encodes like an empty one, to no ids; a null doc_id is kept as it
is; repeated rows give repeated results; unpaired surrogates do not occur in Spark strings.
Vocabularies that lack a single byte raise on the first text that needs it.
"""

from __future__ import annotations

import base64
import hashlib
from functools import lru_cache

import numpy as np
import pandas as pd
import regex
import tiktoken
import xxhash
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from skewindex.llm.common import block_bytes, partitions, release, shard_count, squeeze, unsqueeze

PIECE_WORDS = 30_000  # distinct words that a shard gets at least from the whole corpus, roughly


@lru_cache(maxsize=4)
def ranks(path: str) -> dict[bytes, int]:
    """The vocabulary file of a path that every machine has: base64 token, space, rank a line."""
    with open(path, "rb") as lines:
        return {base64.b64decode(token): int(rank) for token, rank in (line.split() for line in lines if line.strip())}


@lru_cache(maxsize=4)
def encoder(path: str, pattern: str) -> tiktoken.Encoding:
    return tiktoken.Encoding("given", pat_str=pattern, mergeable_ranks=ranks(path), special_tokens={})


@lru_cache(maxsize=4)
def token_bytes(path: str) -> list[bytes]:
    """The token-byte table: bytes of each id."""
    table = [b""] * (max(ranks(path).values()) + 1)
    for token, rank in ranks(path).items():
        table[rank] = token
    return table


def _pack(words: list[bytes]) -> bytes:
    sizes = np.fromiter(map(len, words), np.uint32, len(words))
    head = squeeze(sizes)
    body = zstandard.ZstdCompressor(level=1).compress(b"".join(words))
    return len(head).to_bytes(4, "little") + head + body


def _unpack(data: bytes) -> list[bytes]:
    at = 4 + int.from_bytes(data[:4], "little")
    ends = np.cumsum(unsqueeze(data[4:at], np.uint32)).tolist()
    body = zstandard.ZstdDecompressor().decompress(data[at:])
    return [body[a:b] for a, b in zip([0, *ends], ends, strict=False)]


class _Numbers(dict):
    def __missing__(self, word: str) -> int:
        n = self[word] = len(self)
        return n


def _fields(*parts: bytes) -> bytes:
    return b"".join(len(x).to_bytes(8, "little") + x for x in parts)


def _parted(data: bytes) -> list[bytes]:
    out, at = [], 0
    while at < len(data):
        n = int.from_bytes(data[at : at + 8], "little")
        out.append(data[at + 8 : at + 8 + n])
        at += 8 + n
    return out


def _split(pattern: str, limit: int):
    """Blocks of about `limit` bytes of text, one row each: the documents' word numbers and
    the block's distinct words, in one field so that both readers share one exchange."""
    compiled = regex.compile(pattern)

    def block(texts: list[str | None], ids: list, number: int) -> tuple[int, bytes]:
        numbers, codes, sizes = _Numbers(), [], []
        for text in texts:
            found = compiled.findall(text) if text else []
            codes.append(np.fromiter(map(numbers.__getitem__, found), np.uint32, len(found)))
            sizes.append(len(found))
        nulls = pd.isna(ids)
        return number, _fields(
            squeeze(np.where(nulls, 0, ids).astype(np.int64)),
            squeeze(nulls.astype(np.uint8)),
            squeeze(np.array(sizes, np.uint32)),
            squeeze(np.concatenate(codes)),
            _pack([w.encode() for w in numbers]),
        )

    def split(batches):
        release()
        number = TaskContext.get().partitionId() << 32
        texts, ids, size = [], [], 0
        for pdf in batches:
            for doc_id, text in zip(pdf.doc_id.astype("Int64").astype(object), pdf.text, strict=True):
                texts.append(text)
                ids.append(None if pd.isna(doc_id) else int(doc_id))
                size += 16 + len(text or "")
                if size >= limit:
                    yield pd.DataFrame([block(texts, np.array(ids, object), number)], columns=["block", "data"])
                    texts, ids, size, number = [], [], 0, number + 1
        if texts:
            yield pd.DataFrame([block(texts, np.array(ids, object), number)], columns=["block", "data"])

    return split


def _by_shard(words: list[bytes], shards: int) -> tuple[np.ndarray, np.ndarray]:
    """Numbers of the words in the order (shard, word), and where each shard begins."""
    shard = np.fromiter((xxhash.xxh3_64_intdigest(w) % shards for w in words), np.int64, len(words))
    order = np.array(sorted(range(len(words)), key=words.__getitem__), np.int64)
    order = order[np.argsort(shard[order], kind="stable")]
    return order, np.searchsorted(shard[order], np.arange(shards + 1))


def _deal(shards: int):
    def deal(batches):
        for pdf in batches:
            for block, data in zip(pdf.block, pdf["data"], strict=True):
                words = _unpack(_parted(data)[4])
                order, at = _by_shard(words, shards)
                rows = [
                    (s, block, _pack([words[i] for i in order[a:b]]))
                    for s, (a, b) in enumerate(zip(at[:-1], at[1:], strict=True))
                    if b > a
                ]
                yield pd.DataFrame(rows, columns=["shard", "block", "words"])

    return deal


def _encode(path: str, pattern: str):
    def encode(pdf: pd.DataFrame) -> pd.DataFrame:
        encoding, known, rows = encoder(path, pattern), {}, []
        for shard, block, packed in zip(pdf.shard, pdf.block, pdf.words, strict=True):
            found = []
            for word in _unpack(packed):
                ids = known.get(word)
                if ids is None:
                    ids = known[word] = encoding._encode_single_piece(word)
                found.append(ids)
            sizes = np.fromiter(map(len, found), np.uint16 if max(map(len, found)) < 65536 else np.uint32, len(found))
            flat = np.fromiter((i for ids in found for i in ids), np.uint32, int(sizes.sum()))
            rows.append((block, shard, squeeze(sizes.astype(np.uint32)), squeeze(flat)))
        return pd.DataFrame(rows, columns=["block", "shard", "sizes", "ids"])

    return encode


def _gather(flat: np.ndarray, start: np.ndarray, size: np.ndarray) -> np.ndarray:
    """Concatenates flat[start[i] : start[i] + size[i]] for all i."""
    ends = np.cumsum(size)
    if not len(ends):
        return flat[:0]
    return flat[np.repeat(start - (ends - size), size) + np.arange(ends[-1])]


def _reassemble(shards: int, finish):
    def reassemble(blocks: pd.DataFrame, pieces: pd.DataFrame) -> pd.DataFrame:
        release()
        rows = []
        for block in blocks.itertuples():
            ids, nulls, counts, codes, words = _parted(block.data)
            words = _unpack(words)
            pieces = pieces.sort_values("shard")
            sizes = np.concatenate([unsqueeze(x, np.uint32) for x in pieces.sizes] or [np.zeros(0, np.uint32)]).astype(np.int64)
            flat = np.concatenate([unsqueeze(x, np.uint32) for x in pieces.ids] or [np.zeros(0, np.uint32)])
            if len(sizes) != len(words):
                raise RuntimeError("a block's texts changed between two reads of the input")
            order, _ = _by_shard(words, shards)
            size, start = np.empty(len(words), np.int64), np.empty(len(words), np.int64)
            size[order], start[order] = sizes, np.cumsum(sizes) - sizes
            codes = unsqueeze(codes, np.uint32)
            at = 0
            for doc_id, null, n in zip(
                unsqueeze(ids, np.int64), unsqueeze(nulls, np.uint8), unsqueeze(counts, np.uint32), strict=True
            ):
                mine = codes[at : at + n]
                at += n
                rows.append((None if null else int(doc_id), *finish(_gather(flat, start[mine], size[mine]))))
        return pd.DataFrame(rows, columns=["doc_id", *finish.columns])

    return reassemble


def decode(ids: np.ndarray, path: str) -> bytes:
    """The bytes of a sequence of ids, by the token-byte table."""
    return b"".join(map(token_bytes(path).__getitem__, ids.tolist()))


class Ids:
    """Per document: the ids."""

    columns = ("ids",)
    schema = "ids array<int>"

    def __call__(self, ids: np.ndarray) -> tuple:
        return (ids.astype(np.int32),)


class Digests:
    """Per document: number and SHA-256 of the ids (little-endian 32-bit) and SHA-256 of the
    bytes that they decode to."""

    columns = ("n_tokens", "ids_sha256", "decoded_sha256")
    schema = "n_tokens long, ids_sha256 string, decoded_sha256 string"

    def __init__(self, path: str):
        self.path = path

    def __call__(self, ids: np.ndarray) -> tuple:
        return (
            len(ids),
            hashlib.sha256(ids.astype("<u4").tobytes()).hexdigest(),
            hashlib.sha256(decode(ids, self.path)).hexdigest(),
        )


def encode_documents(docs: DataFrame, path: str, pattern: str, finish=None) -> DataFrame:
    """doc_id and what `finish` (Ids() unless given) makes of each document's ids.

    path: a rank file that exists under this path on every machine; pattern: its pre-token
    pattern. Every match is encoded separately, without special tokens.
    """
    finish = finish or Ids()
    parts = partitions(docs.sparkSession)
    total = docs.agg(F.sum(F.octet_length("text").cast("long"))).first()[0] or 0
    shards = shard_count(total, 50 * PIECE_WORDS)
    split = (
        docs.select(F.col("doc_id").cast("long"), "text")
        .mapInPandas(_split(pattern, block_bytes(total)), "block long, data binary")
        .repartition(parts, "block")
    )
    pieces = (
        split.mapInPandas(_deal(shards), "shard int, block long, words binary")
        .groupBy("shard")
        .applyInPandas(_encode(path, pattern), "block long, shard int, sizes binary, ids binary")
    )
    return (
        split.groupBy("block")
        .cogroup(pieces.groupBy("block"))
        .applyInPandas(_reassemble(shards, finish), f"doc_id long, {finish.schema}")
    )
