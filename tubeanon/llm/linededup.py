"""Line deduplication by range-partitioned line hashes.

Lines become (hash, document, position) rows that are range-partitioned on all of these together and sorted within the
partitions by hash, then document from the largest down, then position. As the ranges are cut on the whole key, a line that
makes up a third of all lines spans many partitions. Each partition is streamed once: the first document of a hash keeps its
lines; the lines of later documents go once the hash is known to have enough documents. Only the first and the last hash of
a partition can continue in another; their rows wait, and two summary rows for each partition (on the driver: a few numbers
for each task) settle them. What returns to the documents is a compressed bitmap of kept lines for each document that loses
any, never text.

Defined results: null or empty text is one empty line; repeated rows of one document id count as one document, and each of
the rows gets that id's bitmap by position; ids must cast to long, rows without one lose nothing; a line that stands twice in
its largest document stays twice; a text of any length is split whole; an empty table gives none; further columns of the input
stay, whatever their names.
"""

from __future__ import annotations

import hashlib
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import free_name, materialise, release

MIN_CHARS, MIN_DOCS = 20, 3
_STRIP = b" \t\n\x0b\x0c\r"


def line_keys(docs: DataFrame, id_col: str, text_col: str, min_chars: int) -> DataFrame:
    """(h1, h2, doc, pos) of every line whose key has at least min_chars code points; a 128-bit hash stands for the key."""

    def split(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids, texts = batch.column(0), batch.column(1).cast(pa.large_binary())
            row, pos, keys = [], [], []
            for i, text in enumerate(texts.to_pylist()):
                if text and len(text) >= min_chars:
                    for j, line in enumerate(text.split(b"\n")):
                        if len(line) >= min_chars:
                            key = line.strip(_STRIP).lower()
                            if len(key) >= min_chars and (key.isascii() or len(key.decode()) >= min_chars):
                                row.append(i), pos.append(j), keys.append(xxhash.xxh3_128_digest(key))
            h = np.frombuffer(b"".join(keys), np.int64).reshape(-1, 2)
            del texts, keys
            release()
            yield pa.RecordBatch.from_arrays(
                [pa.array(h[:, 0]), pa.array(h[:, 1]), ids.take(pa.array(row, pa.int64())), pa.array(pos, pa.int32())], ["h1", "h2", "doc", "pos"],
            )

    return docs.select(F.col(id_col).cast("long"), text_col).where(F.col(id_col).isNotNull()).mapInArrow(split, "h1 long, h2 long, doc long, pos int")


def _stream(min_docs: int):
    """Rows of a sorted partition -> rows to drop, rows that wait for other partitions (edge 1: first hash, 2: last, 3: both), summaries (pos null)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        part = TaskContext.get().partitionId()
        names = ["part", "h1", "h2", "doc", "pos", "nth", "edge"]
        state = {"h": None, "first": True, "docs": 0, "doc": None, "head": [], "lo": None}
        out: list[list] = []

        def emit(rows, edge, h):
            for doc, pos, nth in rows:
                out.append([part, h[0], h[1], doc, pos, nth, edge])

        def close(last: bool):
            """The hash in hand ends, here or (last) with the partition."""
            if state["h"] is None:
                return
            edge = (1 if state["first"] else 0) + (2 if last else 0)
            if edge:
                emit(state["wait"], edge, state["h"])
                out.append([part, *state["h"], state["doc"], None, state["docs"], edge])
                out.append([part, *state["h"], state["lo"], None, -1, edge])
            elif state["docs"] >= min_docs:
                emit(state["wait"], 0, state["h"])
            state["first"] = False

        def flush():
            cols = list(zip(*out)) if out else [[]] * 7
            kinds = [pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.int32()]
            out.clear()
            return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds)], names)

        for batch in batches:
            h1, h2, docs, pos = (batch.column(i).to_pylist() for i in range(4))
            for a, b, doc, p in zip(h1, h2, docs, pos):
                if state["h"] != (a, b):
                    close(False)
                    state |= {"h": (a, b), "docs": 0, "doc": None, "wait": [], "lo": doc}
                if doc != state["doc"]:
                    state["docs"] += 1
                    state["doc"] = doc
                nth = state["docs"]
                if state["first"]:
                    # Waits for what stands before this partition: settled with the summaries.
                    out.append([part, a, b, doc, p, nth, 1])
                elif nth >= min_docs:
                    out.append([part, a, b, doc, p, nth, 0])  # enough documents are known: it goes at once
                elif nth > 1:
                    state["wait"].append((doc, p, nth))  # at most min_docs - 2 documents' lines
            if len(out) > 10_000:
                yield flush()
        close(True)
        yield flush()

    return run


def dropped_lines(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", min_chars: int = MIN_CHARS, min_docs: int = MIN_DOCS) -> DataFrame:
    """(doc, pos) of every line that goes."""
    spark = docs.sparkSession
    lines = line_keys(docs, id_col, text_col, min_chars)
    n = max(int(spark.conf.get("spark.sql.shuffle.partitions")), 1)
    lines = lines.withColumn("down", -F.col("doc")).repartitionByRange(n, "h1", "h2", "down", "pos").sortWithinPartitions("h1", "h2", "down", "pos")
    rows = materialise(
        lines.select("h1", "h2", "doc", "pos").mapInArrow(_stream(min_docs), "part int, h1 long, h2 long, doc long, pos int, nth int, edge int"),
        "line-drops",
    )
    edges = settle_edges(rows.where("pos IS NULL").collect(), min_docs)  # four rows for each partition at most
    settled = spark.createDataFrame(edges, "part int, h1 long, h2 long, before int, last_before long, total int")
    waiting = rows.where("pos IS NOT NULL AND edge > 0").join(F.broadcast(settled), ["part", "h1", "h2"])
    nth = F.col("nth") + F.col("before")
    return rows.where("pos IS NOT NULL AND edge = 0").select("doc", "pos").unionByName(waiting.where((F.col("total") >= min_docs) & (nth > 1)).select("doc", "pos"))


def settle_edges(summaries: list, min_docs: int) -> list[tuple]:
    """For the first and last hash of each partition: documents of that hash in earlier partitions, and in all.

    A document that ends one partition and begins the next counts once.
    """
    at: dict = {}
    for r in summaries:
        x = at.setdefault((r["h1"], r["h2"]), {}).setdefault(r["part"], {})
        if r["nth"] < 0:
            x["lo"] = r["doc"]
        else:
            x |= {"docs": r["nth"], "hi": r["doc"]}
    out = []
    for (h1, h2), parts in at.items():
        before, last, rows = 0, None, []
        for part in sorted(parts):
            x = parts[part]
            shared = int(last is not None and x["lo"] == last)
            rows.append((part, h1, h2, before - shared, last))
            before, last = before + x["docs"] - shared, x["hi"]
        out += [(*r, before) for r in rows]
    return out


def keep_bitmaps(drops: DataFrame) -> DataFrame:
    """(doc, n_dropped, dropped): a compressed bitmap of the lines that go; all other lines stay."""

    def pack(keys, groups):
        for doc, positions in zip(keys, groups):
            bits = np.zeros(max(positions) + 1, bool)
            bits[positions] = True
            yield doc, int(bits.sum()), zlib.compress(np.packbits(bits, bitorder="little").tobytes(), 1)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = list(pack(batch.column(0).to_pylist(), batch.column(1).to_pylist()))
            yield pa.RecordBatch.from_arrays(
                [pa.array([r[0] for r in rows], pa.int64()), pa.array([r[1] for r in rows], pa.int64()), pa.array([r[2] for r in rows], pa.binary())],
                ["doc", "n_dropped", "dropped"],
            )

    return drops.groupBy("doc").agg(F.collect_set("pos").alias("pos")).mapInArrow(run, "doc long, n_dropped long, dropped binary")


def kept_lines(text: str | None, dropped: bytes | None) -> tuple[int, int, str]:
    lines = (text or "").split("\n")
    if dropped is None:
        return len(lines), 0, text or ""
    bits = np.unpackbits(np.frombuffer(zlib.decompress(dropped), np.uint8), bitorder="little")
    kept = [x for i, x in enumerate(lines) if i >= bits.size or not bits[i]]
    return len(lines), len(lines) - len(kept), "\n".join(kept)


def with_bitmaps(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", min_chars: int = MIN_CHARS, min_docs: int = MIN_DOCS) -> DataFrame:
    """docs and, as last column, the bitmap of the lines that go (null: every line stays). Documents without a loss keep a null, so nothing is lost in the join."""
    maps = keep_bitmaps(dropped_lines(docs, id_col, text_col, min_chars, min_docs))
    doc = free_name(docs, "doc")
    maps = materialise(maps.select(F.col("doc").alias(doc), F.col("dropped").alias(free_name(docs, "dropped"))), "line-bitmaps")
    # The same plan at every size: a broadcast of the bitmaps would grow with the data.
    return docs.join(maps.hint("merge"), F.col(id_col).cast("long") == F.col(doc), "left").drop(doc)


def dedup_report(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", min_chars: int = MIN_CHARS, min_docs: int = MIN_DOCS) -> DataFrame:
    """(id, n_lines, n_dropped, kept_sha256) for each row of docs."""

    def digest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            got = [kept_lines(t, d) for t, d in zip(batch.column(1).to_pylist(), batch.column(2).to_pylist())]
            yield pa.RecordBatch.from_arrays(
                [
                    batch.column(0), pa.array([g[0] for g in got], pa.int64()), pa.array([g[1] for g in got], pa.int64()),
                    pa.array([hashlib.sha256(g[2].encode()).hexdigest() for g in got], pa.string()),
                ],
                ["id", "n_lines", "n_dropped", "kept_sha256"],
            )

    kind = docs.schema[id_col].dataType.simpleString()
    out = with_bitmaps(docs.select(id_col, text_col), id_col, text_col, min_chars, min_docs).mapInArrow(
        digest, f"id {kind}, n_lines long, n_dropped long, kept_sha256 string",
    )
    return out.withColumnRenamed("id", id_col)


def dedup_text(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", min_chars: int = MIN_CHARS, min_docs: int = MIN_DOCS) -> DataFrame:
    """docs with the lines dropped from the text; null stays null."""
    names = docs.columns

    def apply(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts, maps = batch.column(names.index(text_col)), batch.column(len(names)).to_pylist()
            if any(m is not None for m in maps):
                texts = pa.array([t if m is None or t is None else kept_lines(t, m)[2] for t, m in zip(texts.to_pylist(), maps)], texts.type)
            cols = [texts if i == names.index(text_col) else batch.column(i) for i in range(len(names))]
            yield pa.RecordBatch.from_arrays(cols, names)
            del cols, texts
            release()

    return with_bitmaps(docs, id_col, text_col, min_chars, min_docs).mapInArrow(apply, docs.schema)
