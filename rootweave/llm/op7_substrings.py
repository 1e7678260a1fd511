"""Substring deduplication by super-k-mer partitioning.

Windows of `width` words that follow each other and share a minimiser (the
smallest hash of `mer` words in them) travel as one packed string to the bucket
of that minimiser, so equal windows always meet. In a bucket, sorting brings equal
windows together; hashes order them and the words themselves decide. The earliest
start of a window stays and marks all later ones, whose words are removed.

Hot minimisers (of a phrase that very many texts have) are looked for in a sample of
at most about `SAMPLE` bytes; their windows go by a second minimiser too, the smallest
hash in another order, which again is a function of the window alone. The sample only
decides where windows meet, never what is found.

Hot passages: each chunk of documents settles its own repeats first and sends each
distinct window once, so a bucket gets a passage once per chunk, not per copy.

Null and empty texts have no words; texts of fewer words than a window keep all.
Rows that share an id stand at the same place: a window doesn't remove itself in a
repeated row. A null id counts as the smallest.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from itertools import compress

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, functions as F

from ..sources.tables import plan_bytes, table, workers, written
from .textblocks import Words, buckets, few, flat, mixed, pack, pieces, sliding_min, trim, unpack, windows, words

WIDTH, MER = 20, 5
CHUNK = 8 << 20
#: Bytes of text searched for hot minimisers, and strings of one minimiser in it from which on it is hot.
SAMPLE, HOT = 16 << 20, 32
MOST_PARTITIONS = 1 << 16
NONE = -(1 << 63)
OTHER = np.uint64(0xA0761D6478BD642F)


def later(w: Words, hashes: np.ndarray, at: np.ndarray, key: np.ndarray, pos: np.ndarray, width: int) -> np.ndarray:
    """Of the windows that begin at the words `at`: which have an equal one at a smaller (key, pos)."""
    order = np.lexsort((pos, key))
    order = order[np.argsort(hashes[at[order]], kind="stable")]
    h = hashes[at[order]]
    head = np.ones(len(order), bool)
    head[1:] = h[1:] != h[:-1]
    first = order[np.maximum.accumulate(np.where(head, np.arange(len(order)), 0))]
    out = np.zeros(len(at), bool)
    rest = ~head
    mine, its = order[rest], first[rest]
    same = np.ones(len(mine), bool)
    for j in range(width):
        same &= w.codes[at[mine] + j] == w.codes[at[its] + j]
    out[mine] = same & ((key[mine] != key[its]) | (pos[mine] != pos[its]))
    if not same.all():  # equal hashes of other words: compare these among themselves
        seen: dict[bytes, int] = {}
        for i in mine[~same].tolist():
            k = seen.setdefault(w.codes[at[i] : at[i] + width].tobytes(), i)
            out[i] = (key[k], pos[k]) != (key[i], pos[i])
    return out


def runs(at: np.ndarray, *same: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Where runs of neighbours begin in `at`, and how long they are; a run keeps every array of `same` constant."""
    if not len(at):
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    cut = np.diff(at) != 1
    for s in same:
        cut |= s[1:] != s[:-1]
    begin = np.concatenate([[0], np.flatnonzero(cut) + 1])
    return begin, np.diff(np.append(begin, len(at)))


def minimisers(h: np.ndarray, width: int, mer: int, hot: np.ndarray) -> np.ndarray:
    """What each window of a run of word hashes is dealt by: its minimiser, and a second one if that is hot."""
    each = windows(h, mer)
    least = sliding_min(each, width - mer + 1)
    if len(hot) and (warm := np.isin(least, hot)).any():
        least = np.where(warm, mixed(least ^ mixed(sliding_min(mixed(each ^ OTHER), width - mer + 1))), least)
    return least


def tally(width: int, mer: int):
    """For mapInArrow: (text) in, how many strings each minimiser would get out."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in pieces(batches, "text", CHUNK):
            w = words(*flat(batch.column(0)))
            if len(w.codes) < width:
                continue
            least = minimisers(w.hashes(), width, mer, np.zeros(0, np.uint64))
            names, n = np.unique(least[np.diff(least, prepend=~least[0]) != 0], return_counts=True)
            yield pa.RecordBatch.from_arrays([pa.array(names.view(np.int64)), pa.array(n)], ["least", "n"])

    return run


def hot_minimisers(texts: DataFrame, count: int, width: int, mer: int) -> np.ndarray:
    """Minimisers with more strings of the sample than a bucket of so many should have; at most one for each HOT strings."""
    share = min(1.0, SAMPLE / max(1, plan_bytes(texts)))
    some = texts.filter(F.pmod(F.xxhash64("text", F.lit(17)), F.lit(1 << 30)) < int(share * (1 << 30))) if share < 1 else texts
    found = written(some.select("text").mapInArrow(tally(width, mer), "least long, n long").groupBy("least").agg(F.sum("n").alias("n")), "minimisers")
    total = found.agg(F.sum("n")).first()[0] or 0
    rows = found.filter(F.col("n") >= max(HOT, total // count)).select("least").collect()
    return np.sort(np.array([r[0] for r in rows], np.int64)).view(np.uint64)


def split(count: int, width: int, mer: int, hot: np.ndarray):
    """For mapInArrow: (key, row, text) in, one packed string for each bucket of a chunk out."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in pieces(batches, "text", CHUNK):
            key, row = (batch.column(i).to_numpy(zero_copy_only=False) for i in (0, 1))
            data, offsets = flat(batch.column(2))
            w = words(data, offsets)
            n = len(w.codes) - width + 1
            size = np.diff(w.first)
            doc = np.repeat(np.arange(len(size)), size)
            pos = np.arange(len(doc)) - w.first[doc]
            if n <= 0 or size.max() < width:
                continue
            h = w.hashes()
            window, least = windows(h, width), minimisers(h, width, mer, hot)
            at = np.flatnonzero(pos[:n] + width <= size[doc[:n]])
            known = later(w, window, at, key[doc[at]], pos[at], width)
            gone, sent = at[known], at[~known]
            b, length = runs(gone, doc[gone])
            local = pack(key[doc[gone[b]]], row[doc[gone[b]]], pos[gone[b]], length)
            b, length = runs(sent, doc[sent], least[sent])
            begin = sent[b]
            bucket = (mixed(least[begin]) % np.uint64(count)).astype(np.int64)
            order = np.argsort(bucket, kind="stable")
            begin, length, bucket = begin[order], length[order], bucket[order]
            raw = data.tobytes()
            low, high = w.starts[begin], w.ends[begin + length + width - 2]
            edges = np.searchsorted(bucket, np.arange(count + 1))
            out, blobs, done = [], [], []
            for k in np.unique(bucket).tolist():
                s = slice(edges[k], edges[k + 1])
                own = [raw[x:y] for x, y in zip(low[s].tolist(), high[s].tolist(), strict=True)]
                out.append(k)
                blobs.append(pack(key[doc[begin[s]]], row[doc[begin[s]]], pos[begin[s]], high[s] - low[s], b"".join(own)))
                done.append(b"")
            out.append(int(mixed(np.array([key[0]]).view(np.uint64))[0] % np.uint64(count)))
            blobs.append(b"")
            done.append(local)
            yield pa.RecordBatch.from_arrays([pa.array(out, pa.int64()), pa.array(blobs, pa.binary()), pa.array(done, pa.binary())], ["bucket", "packed", "done"])
        trim()

    return run


SPANS = "key long, row long, pos long, n long"


def meet(width: int):
    """For applyInArrow: all packed strings of a bucket in, spans of windows to remove out."""

    def run(group: pa.Table) -> pa.Table:
        spans: list[list[np.ndarray]] = [[], [], [], []]
        heads, texts = [], []
        for packed, done in zip(group.column("packed"), group.column("done"), strict=True):
            if packed.as_py():
                *head, text = unpack(packed.as_py())
                heads.append([np.frombuffer(x, np.int64) for x in head])
                texts.append(text)
            if done.as_py():
                for to, x in zip(spans, unpack(done.as_py()), strict=True):
                    to.append(np.frombuffer(x, np.int64))
        if heads:
            key, row, start, length = (np.concatenate(x) for x in zip(*heads, strict=True))
            data = np.frombuffer(b"".join(texts), np.uint8)
            del texts, heads
            w = words(data, np.concatenate([[0], np.cumsum(length)]))
            size = np.diff(w.first)
            part = np.repeat(np.arange(len(size)), size)
            inner = np.arange(len(part)) - w.first[part]
            n = len(part) - width + 1
            at = np.flatnonzero(inner[:n] + width <= size[part[:n]])
            own = part[at]
            pos = start[own] + inner[at]
            gone = later(w, windows(w.hashes(), width), at, key[own], pos, width)
            at, own, pos = at[gone], own[gone], pos[gone]
            b, count = runs(at, own)
            for to, x in zip(spans, (key[own[b]], row[own[b]], pos[b], count), strict=True):
                to.append(x)
        trim()
        return pa.table({name: np.concatenate(x) if x else np.zeros(0, np.int64) for name, x in zip(("key", "row", "pos", "n"), spans, strict=True)})

    return run


def cut(width: int, with_text: bool):
    """For mapInArrow: (id, text, spans) in, what is kept of each text out."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            total, lost, digests, kept = [], [], [], []
            for text, spans in zip(batch.column(1), batch.column(2), strict=True):
                own = (text.as_py() or "").encode().split()
                total.append(len(own))
                if spans.is_valid and len(spans):
                    edge = np.zeros(len(own) + 1, np.int64)
                    pos, n = (spans.values.field(k).to_numpy(zero_copy_only=False) for k in ("pos", "n"))
                    np.add.at(edge, pos, 1)
                    np.add.at(edge, pos + n + width - 1, -1)
                    own = list(compress(own, (np.cumsum(edge[:-1]) == 0).tolist()))
                lost.append(total[-1] - len(own))
                text = b" ".join(own)
                digests.append(hashlib.sha256(text).hexdigest())
                kept.append(text.decode() if with_text else None)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(total, pa.int64()), pa.array(lost, pa.int64()), pa.array(digests, pa.string()), pa.array(kept, pa.string())], ["id", "n_words", "n_removed", "kept_sha256", "kept"])

    return run


def dedup(docs: DataFrame, *, width: int = WIDTH, mer: int = MER, key: str = "doc_id", text: str = "text", with_text: bool = True) -> DataFrame:
    """Each document with the words kept of it, once every repeated window of `width` words is removed."""
    workers(docs.sparkSession)
    rows = docs.select(F.coalesce(F.col(key).cast("long"), F.lit(NONE)).alias("key"), F.xxhash64(F.col(key), F.col(text)).alias("row"), F.col(text).alias("text"), F.col(key).alias("id"))
    count = buckets(docs, 4 << 20)
    hot = hot_minimisers(rows.select("text"), count, width, mer)
    sent = rows.select("key", "row", "text").mapInArrow(split(count, width, mer, hot), "bucket long, packed binary, done binary")
    spans = written(sent.repartition(min(count, MOST_PARTITIONS), "bucket").groupBy("bucket").applyInArrow(meet(width), SPANS), "spans")
    marked = spans.groupBy("key", "row").agg(F.collect_list(F.struct("pos", "n")).alias("spans"))
    named = few(spans.select("key", "row").distinct())
    whole = rows.join(named, ["key", "row"], "left_anti").select("id", "text", F.lit(None).cast("array<struct<pos: bigint, n: bigint>>").alias("spans"))
    torn = rows.join(named, ["key", "row"], "left_semi").join(marked, ["key", "row"]).select("id", "text", "spans")
    out = whole.unionByName(torn).mapInArrow(cut(width, with_text), f"id {rows.schema['id'].dataType.simpleString()}, n_words long, n_removed long, kept_sha256 string, kept string")
    return out.select(F.col("id").alias(key), "n_words", "n_removed", "kept_sha256", *([F.col("kept").alias(text)] if with_text else []))


def op7_superkmer_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return dedup(table(spark, sf_dir, "documents"), with_text=False)


QUERIES = {"op7_superkmer_dedup": op7_superkmer_dedup}
ORACLES = {
    "op7_superkmer_dedup": r"""
WITH w AS (SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS ws FROM documents),
win AS (SELECT doc_id, p, array_to_string(ws[p:p+19], ' ') AS s FROM (SELECT doc_id, ws, unnest(range(1, len(ws) - 18)) AS p FROM w WHERE len(ws) >= 20)),
dup AS (SELECT doc_id, p FROM (SELECT doc_id, p, row_number() OVER (PARTITION BY s ORDER BY doc_id, p) AS k FROM win) WHERE k > 1),
gone AS (SELECT DISTINCT doc_id, unnest(range(p, p + 20)) AS i FROM dup),
each_word AS (SELECT doc_id, unnest(ws) AS word, unnest(range(1, len(ws) + 1)) AS i FROM w),
kept AS (SELECT doc_id, string_agg(word, ' ' ORDER BY i) AS t, count(*) AS k FROM each_word ANTI JOIN gone USING (doc_id, i) GROUP BY doc_id)
SELECT w.doc_id, len(ws)::BIGINT AS n_words, (len(ws) - coalesce(k, 0))::BIGINT AS n_removed, sha256(coalesce(t, '')) AS kept_sha256
FROM w LEFT JOIN kept ON w.doc_id = kept.doc_id
""",
}
