"""Removal of repeated 100-byte strings by difference-cover suffix sorting, dealt over the cluster.

Every 100-byte window names an anchor, its least 24-byte piece by hash. Equal windows have equal anchors, so
the windows of one anchor can be sorted apart from all others. Consecutive windows of one anchor form a
stretch; equal stretches are found by value and only the first of them goes on. Where an anchor has several
different stretches, those are joined into one string whose suffix array is built by the difference cover
modulo 3 (sample suffixes sorted by triples, names recursed on, the rest merged in), and neighbours in the
array with a common prefix of 100 bytes are repeats.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import parts, stored

LENGTH = 100
PIECE = 24
SPAN = LENGTH - PIECE + 1  #: pieces in a window
LONGEST = 1 << 20  #: bytes of a text that are scanned at once
CROWD = 512  #: different stretches of one anchor beyond which they are dealt by parts
OFFSETS = 8  #: window starts in such a part
BYTES_A_SORT = 1_500_000
_RNG = np.random.default_rng(20240229)
_BYTES = _RNG.integers(0, 1 << 63, 256, dtype=np.uint64) | np.uint64(1)


def piece_values(raw: np.ndarray) -> np.ndarray:
    """64-bit value of the PIECE bytes from each position."""
    with np.errstate(over="ignore"):
        step, width, h = np.uint64(0x9E3779B97F4A7C15), 1, _BYTES[raw]
        whole, done, base = None, 0, step
        need = PIECE
        while need:
            if need & 1:
                part = h[done:]
                whole = part if whole is None else whole[: len(part)] * base + part[: len(whole)]
                done += width
            need >>= 1
            if need:
                h = h[:-width] * base + h[width:]
                base, width = base * base, 2 * width
        n = len(raw) - PIECE + 1
        whole = whole[:n]
        whole = (whole ^ (whole >> np.uint64(29))) * np.uint64(0xBF58476D1CE4E5B9)
        return whole ^ (whole >> np.uint64(32))


def stretches(raw: bytes) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Of a text of LENGTH to LONGEST bytes: first and last window start of each stretch, its anchor's position and value."""
    data = np.frombuffer(raw, np.uint8)
    value = piece_values(data)
    n = len(value)
    packed = (value & ~np.uint64(LONGEST - 1)) | np.arange(n, dtype=np.uint64)
    full = -(-n // SPAN) * SPAN
    rows = np.full(full, ~np.uint64(0))
    rows[:n] = packed
    rows = rows.reshape(-1, SPAN)
    ahead = np.minimum.accumulate(rows, 1).ravel()
    behind = np.minimum.accumulate(rows[:, ::-1], 1)[:, ::-1].ravel()
    starts = n - SPAN + 1
    at = (np.minimum(behind[:starts], ahead[SPAN - 1 : SPAN - 1 + starts]) & np.uint64(LONGEST - 1)).astype(np.int64)
    low = np.flatnonzero(np.r_[True, at[1:] != at[:-1]])
    high = np.r_[low[1:], starts] - 1
    return low, high, at[low], value[at[low]]


def suffix_array(text: np.ndarray) -> np.ndarray:
    """Starts of all suffixes of a sequence of non-negative numbers in order, by the difference cover {1, 2} modulo 3."""
    n = len(text)
    if n < 3:
        return np.array(sorted(range(n), key=lambda i: text[i:].tolist()), np.int64)
    t = np.zeros(n + 3, np.int64)
    t[:n] = np.unique(text, return_inverse=True)[1] + 1
    top = int(t.max()) + 1
    ones, twos = np.arange(1, n + (n % 3 == 1), 3), np.arange(2, n, 3)
    sample = np.r_[ones, twos]
    if top < 1 << 20:
        key = (t[sample] * top + t[sample + 1]) * top + t[sample + 2]
        order = np.argsort(key, kind="stable")
        new = np.r_[True, key[order][1:] != key[order][:-1]]
    else:
        order = np.lexsort((t[sample + 2], t[sample + 1], t[sample]))
        s = sample[order]
        new = np.r_[True, (t[s[1:]] != t[s[:-1]]) | (t[s[1:] + 1] != t[s[:-1] + 1]) | (t[s[1:] + 2] != t[s[:-1] + 2])]
    named = np.cumsum(new)
    names = np.empty(len(sample), np.int64)
    names[order] = named
    if named[-1] < len(sample):
        order = suffix_array(names)
    rank = np.zeros(n + 3, np.int64)
    rank[sample[order]] = np.arange(1, len(sample) + 1)
    by_sample = sample[order]
    by_sample = by_sample[by_sample < n]
    zeros = np.arange(0, n, 3)
    big = np.int64(len(sample) + 2)
    zeros = zeros[np.argsort(t[zeros] * big + rank[zeros + 1], kind="stable")]
    first, second = by_sample[by_sample % 3 == 1], by_sample[by_sample % 3 == 2]
    before = np.searchsorted(t[first] * big + rank[first + 1], t[zeros] * big + rank[zeros + 1])
    before = before + np.searchsorted((t[second] * top + t[second + 1]) * big + rank[second + 2], (t[zeros] * top + t[zeros + 1]) * big + rank[zeros + 2])
    out = np.empty(n, np.int64)
    place = np.arange(len(zeros)) + before
    out[place] = zeros
    left = np.ones(n, bool)
    left[place] = False
    out[left] = by_sample
    return out


def equal_windows(text: np.ndarray, order: np.ndarray, valid: np.ndarray, length: int = LENGTH) -> np.ndarray:
    """For suffixes in order: True where one starts a new value of its first ``length`` elements (among valid starts only)."""
    order = order[valid[order]]
    new = np.zeros(len(order), bool)
    new[:1] = True
    for at in range(0, max(0, len(order) - 1), 20_000):
        a, b = order[at : at + 20_000], order[at + 1 : at + 20_001]
        a = a[: len(b)]
        differ = np.zeros(len(b), bool)
        same = np.arange(len(b))
        for k in range(0, length, 10):
            cols = np.arange(k, min(length, k + 10))
            d = (text[a[same][:, None] + cols] != text[b[same][:, None] + cols]).any(1)
            differ[same[d]] = True
            same = same[~d]
        new[at + 1 : at + 1 + len(b)] = differ
    return new


def _pack(bucket: np.ndarray, columns: list[np.ndarray], deltas: tuple[int, ...] = ()) -> list[tuple]:
    """Rows (bucket, bytes of each column) with one row a bucket; columns named in deltas keep differences only."""
    order = np.argsort(bucket, kind="stable")
    bucket = bucket[order]
    columns = [c[order] for c in columns]
    heads = np.flatnonzero(np.r_[True, bucket[1:] != bucket[:-1]]) if len(bucket) else np.zeros(0, np.int64)
    rows = []
    for a, b in zip(heads.tolist(), np.r_[heads[1:], len(bucket)].astype(int).tolist()):
        rows.append((int(bucket[a]), *((np.diff(c[a:b], prepend=0) if k in deltas else c[a:b]).tobytes() for k, c in enumerate(columns))))
    return rows


def _read(packed: pd.Series, kind: str, delta: bool = False) -> np.ndarray:
    arrays = [np.frombuffer(x, kind) for x in packed if x is not None]
    return np.concatenate([np.cumsum(a) if delta else a for a in arrays]) if arrays else np.zeros(0, kind)


def _heads(*keys: np.ndarray) -> np.ndarray:
    n = len(keys[0])
    new = np.zeros(n, bool)
    new[:1] = True
    for k in keys:
        new[1:] |= k[1:] != k[:-1]
    return new


def _later(new: np.ndarray, doc: np.ndarray, low: np.ndarray) -> np.ndarray:
    """Members of a group, ordered by place, that lie behind its first place. Rows repeated at one place do not count."""
    first = np.flatnonzero(new)[np.cumsum(new) - 1] if len(new) else np.zeros(0, np.int64)
    return (doc != doc[first]) | (low != low[first])


def _home(doc: np.ndarray, buckets: int) -> np.ndarray:
    with np.errstate(over="ignore"):
        return ((doc.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(33)).astype(np.int64) % buckets


ENTRY = "bucket int, anchor binary, tip binary, value binary, doc binary, low binary, width binary, gone_doc binary, gone_low binary, gone_width binary"
PLACED = "home int, doc binary, low binary, high binary, key binary"


def _scan(docs: DataFrame, buckets: int) -> DataFrame:
    """All stretches, by anchor; those repeated within a batch only as places."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            texts, ids = batch["text"].tolist(), batch["doc_id"].to_numpy(np.int64)
            for a, b in parts(texts, 8_000_000):
                found = []
                for doc, text in zip(ids[a:b].tolist(), texts[a:b]):
                    raw = text.encode("utf-8", "surrogatepass")
                    for at in range(0, max(0, len(raw) - LENGTH) + 1, LONGEST - LENGTH + 1):
                        piece = raw[at : at + LONGEST]
                        if len(piece) < LENGTH:
                            continue
                        low, high, _, value = stretches(piece)
                        content = np.fromiter((xxhash.xxh3_64_intdigest(piece[x : y + LENGTH]) for x, y in zip(low.tolist(), high.tolist())), np.uint64, len(low))
                        found.append((value, content, np.full(len(low), doc), low + at, high - low + 1))
                if not found:
                    continue
                value, content, doc, low, width = (np.concatenate(c) for c in zip(*found))
                order = np.lexsort((low, doc, content, value))
                new = _heads(value[order], content[order])
                later = np.zeros(len(order), bool)
                later[order] = _later(new, doc[order], low[order])
                bucket = (value % np.uint64(buckets)).astype(np.int64)
                keep = ~later
                v = value[keep]
                tables = []
                for who, cols in ((keep, [(v >> np.uint64(24)).astype("<u4"), (v >> np.uint64(56)).astype("u1"), content[keep], doc[keep], low[keep].astype("<i4"), width[keep].astype("u1")]), (later, [doc[later], low[later].astype("<i4"), width[later].astype("u1")])):
                    tables.append(pd.DataFrame(_pack(bucket[who], cols, (3,) if len(cols) == 6 else (0,)), columns=["bucket", "anchor", "tip", "value", "doc", "low", "width"] if len(cols) == 6 else ["bucket", "gone_doc", "gone_low", "gone_width"]))
                yield tables[0].merge(tables[1], on="bucket", how="outer").astype({"bucket": "int32"}).astype(object).where(lambda t: t.notna(), None).astype({"bucket": "int32"})

    return docs.mapInPandas(run, ENTRY)


def _first_of_each(own: pd.DataFrame, buckets: int) -> pd.DataFrame:
    """Of one bucket of anchors: places of repeated stretches (key -1), and the first of each stretch whose anchor has others."""
    key = (_read(own["anchor"], "<u4").astype(np.int64) | _read(own["tip"], "u1").astype(np.int64) << 32) * buckets + int(own["bucket"].iloc[0])
    value, low, width = _read(own["value"], "<u8"), _read(own["low"], "<i4"), _read(own["width"], "u1").astype(np.int32)
    doc = _read(own["doc"], "<i8", True)
    order = np.lexsort((low, doc, value, key))
    key, value, doc, low, width = (c[order] for c in (key, value, doc, low, width))
    new = _heads(key, value)
    later = _later(new, doc, low)
    kinds = np.zeros(len(key), np.int64)
    if len(key):
        anchors = np.cumsum(_heads(key)) - 1
        kinds = np.bincount(anchors, new)[anchors].astype(np.int64)
    ask = new & (kinds > 1)
    gone = [_read(own["gone_doc"], "<i8", True), _read(own["gone_low"], "<i4"), _read(own["gone_width"], "u1").astype(np.int32)]
    at = [np.concatenate(x) for x in ((doc[later], gone[0], doc[ask]), (low[later], gone[1], low[ask]), (width[later], gone[2], width[ask]))]
    marks = np.concatenate([np.full(later.sum() + len(gone[0]), -1), key[ask] * 2 + (kinds[ask] > CROWD)])
    by = np.lexsort((at[1], at[0]))
    doc, low, high = at[0][by], at[1][by].astype("<i4"), (at[1] + at[2] - 1 + LENGTH)[by].astype("<i4")
    return pd.DataFrame(_pack(_home(doc, buckets), [doc, low, high, marks[by]], (0,)), columns=["home", "doc", "low", "high", "key"])


def merged(low: np.ndarray, high: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Disjoint runs, in order, of the bytes covered by ranges."""
    if not len(low):
        return low, high
    order = np.argsort(low, kind="stable")
    low, reach = low[order], np.maximum.accumulate(high[order])
    new = np.r_[True, low[1:] > reach[:-1]]
    return low[new], reach[np.r_[new[1:], True]]


PER_DOC = "doc_id long, gone binary, wanted binary, bytes long"


def _by_document(own: pd.DataFrame) -> pd.DataFrame:
    """Of one bucket of documents: per document its removed runs, and its stretches still to compare."""
    doc, low, high, key = _read(own["doc"], "<i8", True), _read(own["low"], "<i4"), _read(own["high"], "<i4"), _read(own["key"], "<i8")
    order = np.lexsort((low, doc))
    doc, low, high, key = (c[order] for c in (doc, low, high, key))
    heads = np.flatnonzero(_heads(doc))
    rows = []
    for a, b in zip(heads.tolist(), np.r_[heads[1:], len(doc)].astype(int).tolist()):
        gone = key[a:b] < 0
        x, y = merged(low[a:b][gone], high[a:b][gone])
        want = np.column_stack([low[a:b][~gone], high[a:b][~gone], key[a:b][~gone]]).astype("<i8")
        rows.append((int(doc[a]), np.r_[x, y].astype("<i4").tobytes(), want.tobytes() if len(want) else None, int((want[:, 1] - want[:, 0]).sum())))
    return pd.DataFrame(rows, columns=["doc_id", "gone", "wanted", "bytes"])


SORT = "bucket int, key binary, doc binary, low binary, size binary, content binary, mark binary, at_doc binary, at_low binary"


def _cut_out(wanted: DataFrame, buckets: int) -> DataFrame:
    """Contents of the stretches still to compare, by anchor. A crowded anchor's windows go by value instead, so that no group is without bound."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            for a, b in parts(batch["text"].tolist(), 2_000_000):
                some = batch.iloc[a:b]
                held: dict[int, list] = {}
                window: dict[bytes, tuple[int, int]] = {}
                behind: list[tuple[bytes, int, int]] = []
                for doc, text, ask in zip(some["doc_id"].tolist(), some["text"], some["wanted"]):
                    raw = text.encode("utf-8", "surrogatepass")
                    for low, high, key in np.frombuffer(ask, "<i8").reshape(-1, 3).tolist():
                        if key & 1:
                            for s in range(low, high - LENGTH + 1):
                                mark, place = xxhash.xxh3_128_digest(raw[s : s + LENGTH]), (doc, s)
                                if (old := window.setdefault(mark, place)) > place:
                                    window[mark], place = place, old
                                elif old == place:
                                    continue
                                behind.append((mark, *place))
                        else:
                            held.setdefault(key * 0x9E3779B1 % buckets, []).append((key, doc, low, raw[low:high]))
                rows: dict[int, list] = {}
                for k, x in held.items():
                    keys, docs, lows, contents = zip(*x)
                    rows[k] = [np.array(keys, "<i8").tobytes(), np.array(docs, "<i8").tobytes(), np.array(lows, "<i4").tobytes(), np.array([len(c) for c in contents], "<i4").tobytes(), b"".join(contents), None, None, None]
                marks: dict[int, list] = {}
                for mark, doc, s in [*((m, *p) for m, p in window.items()), *behind]:
                    marks.setdefault(int.from_bytes(mark[:4], "little") % buckets, []).append((mark, doc, s))
                for k, x in marks.items():
                    m, docs, lows = zip(*x)
                    rows.setdefault(k, [None] * 8)[5:] = [b"".join(m), np.array(docs, "<i8").tobytes(), np.array(lows, "<i4").tobytes()]
                yield pd.DataFrame([(k, *r) for k, r in rows.items()], columns=["bucket", "key", "doc", "low", "size", "content", "mark", "at_doc", "at_low"])

    return wanted.select("doc_id", "text", "wanted").mapInPandas(run, SORT)


def repeats(contents: list[bytes], doc: np.ndarray, low: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Places (doc, start) of windows that also start earlier, among the given cut-outs of documents."""
    size = np.array([len(c) for c in contents])
    text = np.frombuffer(b"\0".join(contents) + b"\0", np.uint8).astype(np.int16) + 1
    begin = np.r_[0, np.cumsum(size + 1)[:-1]]
    text[np.cumsum(size + 1) - 1] = 0
    owner = np.repeat(np.arange(len(contents)), size + 1)
    inside = np.arange(len(text)) - begin[owner]
    valid = inside <= size[owner] - LENGTH
    order = suffix_array(text)
    new = equal_windows(text, order, valid)
    order = order[valid[order]]
    d, s = doc[owner[order]], low[owner[order]] + inside[order]
    group = np.cumsum(new)
    by = np.lexsort((s, d, group))
    d, s, new = d[by], s[by], _heads(group[by])
    later = _later(new, d, s)
    return d[later], s[later]


def _compared(own: pd.DataFrame, buckets: int) -> pd.DataFrame:
    key, doc, low, size = _read(own["key"], "<i8"), _read(own["doc"], "<i8"), _read(own["low"], "<i4").astype(np.int64), _read(own["size"], "<i4").astype(np.int64)
    data = b"".join(x for x in own["content"] if x is not None)
    end = np.cumsum(size)
    contents = [data[e - n : e] for e, n in zip(end.tolist(), size.tolist())]
    found = []
    order = np.argsort(key, kind="stable")
    upto = np.cumsum(size[order])
    at = 0
    while at < len(order):  # whole anchors together, up to BYTES_A_SORT
        to = int(np.searchsorted(upto, (upto[at - 1] if at else 0) + BYTES_A_SORT, "right"))
        to = max(to, at + 1)
        while to < len(order) and key[order[to]] == key[order[to - 1]]:
            to += 1
        some = order[at:to]
        found.append(repeats([contents[i] for i in some.tolist()], doc[some], low[some]))
        at = to
    marks = np.frombuffer(b"".join(x for x in own["mark"] if x is not None), "<u8").reshape(-1, 2)
    d, s = _read(own["at_doc"], "<i8"), _read(own["at_low"], "<i4").astype(np.int64)
    by = np.lexsort((s, d, marks[:, 1], marks[:, 0]))
    later = _later(_heads(marks[by, 0], marks[by, 1]), d[by], s[by])
    found.append((d[by][later], s[by][later]))
    d, s = (np.concatenate(x) for x in zip(*found))
    by = np.lexsort((s, d))
    d, s = d[by], s[by]
    new = np.ones(len(d), bool)
    new[1:] = (d[1:] != d[:-1]) | (s[1:] > s[:-1] + 1)
    last = np.r_[new[1:], True][: len(d)]
    d, a, b = d[new], s[new].astype("<i4"), (s[last] + LENGTH).astype("<i4")
    return pd.DataFrame(_pack(_home(d, buckets), [d, a, b, np.full(len(d), -1)], (0,)), columns=["home", "doc", "low", "high", "key"])


def remove_repeats(docs: DataFrame) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256 for every row of documents.

    Null texts are empty. Texts under 100 bytes lose nothing. Repeated rows of one doc_id start at the same
    places, so neither is earlier; each loses what an earlier document holds. A null doc_id has no place in
    the order: its text is neither removed from nor held against others.
    """
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text"))
    placed = docs.filter("doc_id is not null")
    long_ones = placed.filter(F.octet_length("text") >= LENGTH)
    total = long_ones.agg(F.sum(F.octet_length("text").cast("long"))).first()[0] or 0
    buckets = max(64, total // 12_000_000)
    scanned = _scan(long_ones, buckets)
    first = scanned.groupBy("bucket").applyInPandas(lambda own: _first_of_each(own, buckets), PLACED)
    found = stored(first.groupBy("home").applyInPandas(_by_document, PER_DOC), "found")
    wanted = long_ones.join(found.filter("wanted is not null").select("doc_id", "wanted"), "doc_id")
    to_sort = found.agg(F.sum("bytes")).first()[0] or 0
    sorts = max(64, to_sort // BYTES_A_SORT)
    more = _cut_out(wanted, sorts).groupBy("bucket").applyInPandas(lambda own: _compared(own, buckets), PLACED)
    more = more.groupBy("home").applyInPandas(_by_document, PER_DOC)
    gone = found.select("doc_id", "gone").unionByName(more.select("doc_id", "gone")).groupBy("doc_id").agg(F.collect_list("gone").alias("gone"))

    def finish(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            rows = []
            for text, packed in zip(batch["text"], batch["gone"]):
                raw = (text or "").encode("utf-8", "surrogatepass")
                low, high = [np.concatenate(x) for x in zip(*(np.frombuffer(p, "<i4").reshape(2, -1) for p in packed))] if packed is not None and len(packed) else (np.zeros(0, np.int32),) * 2
                high = np.minimum(high, len(raw))
                low, high = merged(low[low < high], high[low < high])
                kept, at = [], 0
                for a, b in zip(low.tolist(), high.tolist()):
                    kept.append(raw[at:a])
                    at = b
                kept.append(raw[at:])
                rows.append((len(raw), int((high - low).sum()), len(low), hashlib.sha256(b"".join(kept)).hexdigest()))
            out = pd.DataFrame(rows, columns=["n_bytes", "n_removed", "n_spans", "kept_sha256"])
            out.insert(0, "doc_id", batch["doc_id"].array)
            yield out

    return docs.join(gone, "doc_id", "left").mapInPandas(finish, "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string")


def op2_suffix_dedup(spark, sf_dir):
    return remove_repeats(spark.read.parquet(f"{sf_dir}/documents.parquet"))
