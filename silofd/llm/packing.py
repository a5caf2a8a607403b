"""Sequence packing by the sum-of-squares rule.

Documents are tokenised where they lie; only (id, piece, length, checksum) rows move on. Pieces
are dealt over shards of about ``SHARD_PIECES`` by hash, so no key decides a shard's
size, and each shard packs its pieces, longest first: a piece goes to the open sequence whose use makes the sum over all
gaps of (open sequences with that gap) squared smallest; a new sequence is opened when none has room. Sequences that
stay part empty are packed again, as wholes, over fewer shards.

Semantics. Null text is empty; every document ends with one end id, so an empty one is a piece of
length 1. Only documents longer than the capacity are cut; their pieces count from 0 and only the last
may be shorter. Repeated rows are packed once each. An empty table gives no rows. Columns other than
id and text are not read.
"""

from __future__ import annotations

import re
import zlib
from collections import defaultdict
from functools import lru_cache

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import arrow_map, per_task, written

CAPACITY = 2048
END_ID = 0
SHARD_PIECES = 4096
TOKENIZER = "word_bpe_49k.json"
CACHE_WORDS = 400_000
# The word pattern of the tokenizer file, for the characters of the fast path (lower case).
_WORDS = re.compile("[a-zªµºß-öø-ſ]+|[0-9]|'(?:s|t|re|ve|m|ll|d)|[^a-z0-9ªµºß-öø-ſ]+")
_PLAIN = re.compile("[\\t\\n\\r -~¡-±´-¸º»¿-įıĲ-ſ‐-―‘-‟…]*")


def _byte_letters() -> list[str]:
    """The letter that stands for each byte: printable Latin-1 for itself, the rest from U+0100 on."""
    shown = [*range(33, 127), *range(161, 173), *range(174, 256)]
    spare = iter(range(256, 512))
    return [chr(b) if b in shown else chr(next(spare)) for b in range(256)]


class WordEncoder:
    """``encode(text)`` gives the tokenizer's ids as little-endian 32-bit bytes. Words are encoded once and kept in a
    bounded cache; texts with characters outside Latin scripts go to the tokenizer as they are."""

    def __init__(self, path: str | None = None) -> None:
        from silofd import _tokenizer_assets
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path or _tokenizer_assets.path(TOKENIZER))
        self.model, self.letters = self.tokenizer.model, _byte_letters()
        self.cache: dict[str, bytes] = {}
        self.words: dict[str, bytes] = {}

    def word(self, word: str) -> bytes:
        if (known := self.words.get(word)) is None:
            shown = word if word.isascii() else "".join(self.letters[b] for b in word.encode())
            self.words[word] = known = b"".join([t.id.to_bytes(4, "little") for t in self.model.tokenize(shown)])
        return known

    def token(self, token: str) -> bytes:
        """Ids of a run without white space."""
        return b"".join(map(self.word, _WORDS.findall(token)))

    def encode(self, text: str) -> bytes:
        if not _PLAIN.fullmatch(text) or "<|" in text:
            return np.array(self.tokenizer.encode(text, add_special_tokens=False).ids, "<u4").tobytes()
        tokens, cache = text.lower().split(), self.cache
        if len(cache) > CACHE_WORDS:
            cache.clear()
            self.words.clear()
        for w in set(tokens).difference(cache):
            cache[w] = self.token(w)
        return b"".join(map(cache.__getitem__, tokens))


@lru_cache(1)
def encoder(path: str | None = None) -> WordEncoder:
    """One per worker process, so that its cache outlives a task."""
    return WordEncoder(path)


def pieces(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", capacity: int = CAPACITY, tokenizer: str | None = None, with_ids: bool = False) -> DataFrame:
    """doc_id, piece, start, length, ids_crc32 (and ids) of every piece of every document."""
    kind = docs.schema[id_col].dataType.simpleString()
    names = ["doc_id", "piece", "start", "length", "ids_crc32"] + ["ids"] * with_ids

    @per_task
    def factory():
        words, end, width = encoder(tokenizer), np.uint32(END_ID).tobytes(), 4 * capacity

        def work(ids: list, texts: list) -> dict[str, list]:
            rows = []
            for i, text in zip(ids, texts, strict=True):
                data = words.encode(text or "") + end
                for k, at in enumerate(range(0, len(data), width)):
                    part = data[at : at + width]
                    rows.append((i, k, at // 4, len(part) // 4, zlib.crc32(part), *([np.frombuffer(part, "<u4").tolist()] * with_ids)))
            return dict(zip(names, map(list, zip(*rows, strict=True)), strict=True)) if rows else {n: [] for n in names}

        return work

    return arrow_map(docs, [id_col, text_col], f"doc_id {kind}, piece int, start long, length long, ids_crc32 long" + ", ids array<long>" * with_ids, factory)


def sum_of_squares(lengths: list[int], capacity: int = CAPACITY) -> tuple[list[int], list[int]]:
    """(bin, offset) of each item, in the given order. Ties of the rule go to the fullest bin."""
    count = np.zeros(capacity + 1, np.int64)  # open bins by gap; gap 0 is closed and stays 0
    change = np.ones(capacity + 1, np.int64)  # 2 * count + 1, with 0 for the closed gap
    change[0] = 0
    open_bins: dict[int, list[int]] = defaultdict(list)
    bins, offsets, opened = [], [], 0
    for size in lengths:
        if not 0 < size <= capacity:
            raise ValueError(f"no item of {size} fits a bin of {capacity}")
        gaps = np.flatnonzero(count[size:]) + size
        if len(gaps):
            # taking a bin from gap g to gap g - size changes the sum by 2 n(g - size) + 1 - (2 n(g) - 1)
            gap = int(gaps[np.argmin(change[gaps - size] - change[gaps])])
            number = open_bins[gap].pop()
            count[gap] -= 1
            change[gap] -= 2
        else:
            gap, number, opened = capacity, opened, opened + 1
        bins.append(number)
        offsets.append(capacity - gap)
        if rest := gap - size:
            open_bins[rest].append(number)
            count[rest] += 1
            change[rest] += 2
    return bins, offsets


def _pack_shards(items: DataFrame, n_shards: int, capacity: int) -> DataFrame:
    """items: key, length. Gives key, length, shard, bin, offset."""

    def pack(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values(["length", "key"], ascending=[False, True], kind="stable")
        bins, offsets = sum_of_squares(pdf["length"].tolist(), capacity)
        return pdf.assign(bin=bins, offset=offsets)

    dealt = items.withColumn("shard", F.pmod(F.xxhash64("key"), F.lit(n_shards)).cast("int"))
    return dealt.groupBy("shard").applyInPandas(pack, "key long, length long, shard int, bin long, offset long")


def pack(ledger: DataFrame, capacity: int = CAPACITY, shard_pieces: int = SHARD_PIECES) -> DataFrame:
    """Adds sequence_id and offset to rows with a length; other columns pass."""
    keyed = written(ledger.withColumn("key", F.monotonically_increasing_id()), "pieces")
    n = keyed.count()
    first = written(_pack_shards(keyed.select("key", "length"), max(1, -(-n // shard_pieces)), capacity), "packed")
    # sequences with room left go through once more as items of their filled length
    filled = first.groupBy("shard", "bin").agg(F.sum("length").alias("length")).withColumn("key", (F.col("shard").cast("long") * (1 << 31)) + F.col("bin"))
    roomy = written(filled.where(F.col("length") <= capacity // 2).select("key", "length"), "roomy")
    again = _pack_shards(roomy, max(1, -(-roomy.count() // shard_pieces)), capacity)
    moved = again.select(F.col("key").alias("bin_key"), (-1 - (F.col("shard").cast("long") * (1 << 31) + F.col("bin"))).alias("into"), F.col("offset").alias("ahead"))
    placed = first.withColumn("bin_key", F.col("shard").cast("long") * (1 << 31) + F.col("bin")).join(moved, "bin_key", "left")
    placed = placed.select("key", F.coalesce("into", "bin_key").alias("sequence_id"), (F.col("offset") + F.coalesce("ahead", F.lit(0))).alias("offset"))
    return keyed.join(placed, "key").drop("key")


def pack_documents(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", capacity: int = CAPACITY, tokenizer: str | None = None, with_ids: bool = False) -> DataFrame:
    """doc_id, piece, start, length, ids_crc32[, ids], sequence_id, offset."""
    return pack(pieces(docs, id_col, text_col, capacity, tokenizer, with_ids), capacity)
