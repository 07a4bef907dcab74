"""Token counts: a map-side two-tier lookup of pre-token lengths.

First tier: a table of frequent pre-tokens and their token counts (at most FREQUENT entries, so its size doesn't grow with the
data), broadcast once. It comes from about SAMPLE whole documents, drawn at random: it only decides which tier answers, never a
result, so a bounded sample does. Second tier: each worker encodes what is missing there and keeps it in a cache of bounded
size. Pre-tokens are never shuffled; SAMPLE_TASKS tasks hand their most frequent ones to the driver.

Texts holding special strings, characters whose class the pre-token pattern and the library could judge differently
(Unicode versions), or runs of over LONG_RUN characters without a space go to the library as a whole.

Defined results: null or empty text has 0 bytes and 0 tokens; a null id is kept; repeated rows give repeated rows; a text of
any length is counted whole; an empty table gives none; further columns of the input are ignored, whatever their names.
"""

from __future__ import annotations

import re
import uuid
from collections import Counter
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

FREQUENT, COUNTERS, CACHE, LONG_RUN, SAMPLE, SAMPLE_TASKS = 65_536, 262_144, 400_000, 2_000, 20_000, 4
BPE_JSON, BPE_RANKS, SPECIAL = "byte_bpe_50k.json", "byte_bpe_50k.tiktoken", "<|endoftext|>"
#: Blocks in which the pattern's classes and the library's were compared code point by code point and agree.
_STRANGE = re.compile("[^\x00-\u0557\u2000-\u2064\u3041-\u30ff\u4e00-\u9fa5\uac00-\ud7a3]")
_LONG = re.compile(rf"\S{{{LONG_RUN}}}")
_CACHES: dict = {}


def vocabulary(name: str) -> str:
    from tubeanon import _tokenizer_assets

    return _tokenizer_assets.path(name)


@lru_cache(maxsize=4)
def library(path: str):
    import os

    os.environ["TOKENIZERS_PARALLELISM"] = "false"
    from tokenizers import Tokenizer

    return Tokenizer.from_file(path)


@lru_cache(maxsize=4)
def fast_encoder(ranks_path: str):
    """The same vocabulary as merge ranks: the same ids several times faster, on texts that pass `plain`."""
    import base64

    from tubeanon import _tokenizer_assets
    import tiktoken

    with open(ranks_path, "rb") as f:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
    return tiktoken.Encoding("ranks", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})


@lru_cache(maxsize=1)
def pattern():
    from tubeanon import _tokenizer_assets
    import regex

    return regex.compile(_tokenizer_assets.PATTERN)


def plain(text: str) -> bool:
    if not text.isascii() and _STRANGE.search(text) or SPECIAL in text:
        return False
    step = LONG_RUN // 2  # a run of LONG_RUN covers one of these stretches whole
    return all(text.find(" ", p, p + step) >= 0 for p in range(0, len(text) - step, step)) or _LONG.search(text) is None


def encode(text: str | None, json_path: str, ranks_path: str) -> np.ndarray:
    """Token ids (uint32) as the library gives them, by the faster equal encoder where that is safe."""
    if not text:
        return np.zeros(0, np.uint32)
    if plain(text):
        return fast_encoder(ranks_path).encode_to_numpy(text)
    return np.asarray(library(json_path).encode(text, add_special_tokens=False).ids, dtype=np.uint32)


def frequent_pretokens(docs: DataFrame, text_col: str = "text", most: int = FREQUENT, sample: int = SAMPLE) -> list[str]:
    """The most frequent pre-tokens of about `sample` whole texts.

    Each task keeps at most COUNTERS counters and halves them when full, so that rare ones leave, and hands on `most`.
    """

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen, find = Counter(), pattern().findall
        for batch in batches:
            for text in batch.column(0).to_pylist():
                if text:
                    seen.update(find(text))
                    if len(seen) > COUNTERS:
                        seen = Counter({w: n // 2 for w, n in seen.items() if n > 1})
        top = [(w, n) for w, n in seen.most_common(most) if n > 1 and len(w) < 64]
        yield pa.RecordBatch.from_arrays([pa.array([w for w, _ in top], pa.string()), pa.array([n for _, n in top], pa.int64())], ["pretoken", "n"])

    share = min(1.0, sample / max(docs.count(), 1))
    drawn = docs.select(text_col).where(F.rand(17) < share).repartition(SAMPLE_TASKS)
    rows = drawn.mapInArrow(count, "pretoken string, n long").toArrow()  # SAMPLE_TASKS * most rows at most
    total = rows.group_by("pretoken").aggregate([("n", "sum")]).sort_by([("n_sum", "descending"), ("pretoken", "ascending")])
    return total.column("pretoken").slice(0, most).to_pylist()


class _Lengths(dict):
    """pre-token -> token count: the broadcast tier first, then this worker's own, which is emptied when full."""

    def __init__(self, frequent: dict, ranks_path: str):
        super().__init__()
        self.frequent, self.one = frequent, fast_encoder(ranks_path)._encode_single_piece

    def __missing__(self, key: str) -> int:
        n = self.frequent.get(key)
        if n is None:
            n = len(self.one(key))
            if len(self) >= CACHE:
                self.clear()
        if len(key) < 64:
            self[key] = n
        return n


def pack_table(words: list[str], lengths: list[int]) -> tuple[bytes, bytes, bytes]:
    """The frequent tier as three flat arrays: all keys in one string, their sizes, their counts."""
    keys = [w.encode() for w in words]
    return b"".join(keys), np.fromiter(map(len, keys), np.uint8, len(keys)).tobytes(), np.asarray(lengths, np.uint16).tobytes()


def unpack_table(packed: tuple[bytes, bytes, bytes]) -> dict[str, int]:
    keys, sizes, lengths = packed
    ends = np.cumsum(np.frombuffer(sizes, np.uint8).astype(np.int64))
    counts = np.frombuffer(lengths, np.uint16).tolist()
    return {keys[e - s : e].decode(): n for e, s, n in zip(ends.tolist(), np.frombuffer(sizes, np.uint8).tolist(), counts)}


def count_tokens(
    docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", limit: int = 1024, json_path: str | None = None, ranks_path: str | None = None,
) -> DataFrame:
    """(id, n_bytes, n_tokens, over_limit) of every whole text."""
    json_path, ranks_path = json_path or vocabulary(BPE_JSON), ranks_path or vocabulary(BPE_RANKS)
    words = frequent_pretokens(docs, text_col)
    one = fast_encoder(ranks_path)._encode_single_piece
    words = [w for w in words if len(w.encode()) < 256]
    key = uuid.uuid4().hex
    sent = docs.sparkSession.sparkContext.broadcast(pack_table(words, [len(one(w)) for w in words]))

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        if key not in _CACHES:  # once for each worker process
            _CACHES.clear()
            _CACHES[key] = _Lengths(unpack_table(sent.value), ranks_path)
        get, find = _CACHES[key].__getitem__, pattern().findall
        for batch in batches:
            ids, texts = batch.column(0), batch.column(1).to_pylist()
            n_bytes = [0 if t is None else len(t.encode()) for t in texts]
            n = [0 if not t else sum(map(get, find(t))) if plain(t) else len(library(json_path).encode(t, add_special_tokens=False).ids) for t in texts]
            n = np.asarray(n, np.int64)
            yield pa.RecordBatch.from_arrays([ids, pa.array(n_bytes, pa.int64()), pa.array(n), pa.array(n > limit)], ["id", "n_bytes", "n_tokens", "over_limit"])

    kind = docs.schema[id_col].dataType.simpleString()
    out = docs.select(id_col, text_col).mapInArrow(count, f"id {kind}, n_bytes long, n_tokens long, over_limit boolean")
    return out.withColumnRenamed("id", id_col)
