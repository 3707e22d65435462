"""Token ids of documents in flat files.

A part has three files: ``.ids`` (unsigned, 16-bit where the vocabulary fits and else 32-bit), ``.ends`` (unsigned 64-bit, ids up to each document's
end within the part) and ``.docs`` (64-bit document ids; the part's leading null ids are counted in the
manifest). All are little-endian. Parts follow each other in ascending doc_id order, so a prefix sum over the
parts' counts gives each part's base and nothing is renumbered.
"""

from __future__ import annotations

import json
import os
import uuid
import zlib
from collections.abc import Iterator
from itertools import chain
from urllib.parse import urlparse

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import parts, scratch_path, worker_cache, tidied

END_ID = 2
MOST_PIECES = 2_500_000  #: encodings a worker keeps, those of the first pieces it meets; others are made each time
TOGETHER = 2000
MANIFEST = "part int, name string, kind string, docs long, null_ids long, tokens long"


def default_vocabulary() -> str:
    from blameflow import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


def _local(root: str) -> str | None:
    url = urlparse(root)
    return url.path if url.scheme in ("", "file") else None


def _open(root: str, name: str, mode: str):
    """A file under root: the file system's own where all machines share it, else through Arrow's."""
    if (path := _local(root)) is not None:
        return open(f"{path}/{name}", mode)
    from pyarrow import fs

    store, path = fs.FileSystem.from_uri(root)
    return store.open_output_stream(f"{path}/{name}") if "w" in mode else store.open_input_file(f"{path}/{name}")


def _mapped(root: str, name: str, kind: str) -> np.ndarray:
    if (path := _local(root)) is not None:
        full = f"{path}/{name}"
        return np.memmap(full, kind, "r") if os.path.getsize(full) else np.zeros(0, kind)
    with _open(root, name, "rb") as f:
        return np.frombuffer(f.read(), kind)


class PieceEncoder:
    """Ids of whole texts. White space always splits in this vocabulary, so each piece between blanks is encoded
    once. What is known lies in arrays ordered by the piece's 64-bit hash, about 20 bytes a piece. The hash is salted
    anew in every worker and is trusted: comparing the pieces themselves doubled the time."""

    def __init__(self, vocabulary: str, end_id: int = END_ID):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(vocabulary)
        added = self.tokenizer.get_added_tokens_decoder()
        self.kind = "<u2" if max(self.tokenizer.get_vocab_size(), *added, end_id) < 1 << 16 else "<u4"
        self.mark_id, self.mark = min(((i, t.content) for i, t in added.items()), default=(None, ""))
        ids = lambda x: self.tokenizer.encode(x, add_special_tokens=False).ids
        self.splits = _folds_case_and_parts_marks(vocabulary) and all(ids("Word" + x) == ids("word") + ids(x) and ids("É" + x) == ids("é") + ids(x) for x in ".,!")
        self.keys, self.start, self.count = np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0, np.int32)
        self.flat, self.used = np.full(1 << 16, end_id, self.kind), 1  # the end id stands first

    def _ids(self, piece: str) -> bytes:
        return np.array(self.tokenizer.encode(piece, add_special_tokens=False).ids, self.kind).tobytes()

    def _find(self, hashes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        if not len(self.keys):
            return np.zeros(len(hashes), np.int64), np.zeros(len(hashes), bool)
        at = np.minimum(np.searchsorted(self.keys, hashes), len(self.keys) - 1)
        return at, self.keys[at] == hashes

    def _learn(self, new: list[str], hashes: np.ndarray) -> None:
        """Case is folded and a word's end mark stands alone in this vocabulary, so most new pieces are known
        words; the rest are encoded many in one call, with a special token between them to tell where each ends."""
        cores = [self._core(p) for p in new]
        wanted = list({c for core in cores for c in core})
        core_hash = np.fromiter(map(hash, wanted), np.int64, len(wanted))
        at, found = self._find(core_hash)
        known: dict[str, bytes] = {}
        for k in np.flatnonzero(found).tolist():
            a = self.start[at[k]]
            known[wanted[k]] = self.flat[a : a + self.count[at[k]]].tobytes()
        fresh = [wanted[k] for k in np.flatnonzero(~found).tolist()]
        self._encode(fresh, known)
        own = set(new)
        more = [c for c in fresh if c not in own]
        blobs = [known[c[0]] if len(c) == 1 else known[c[0]] + known[c[1]] for c in cores] + [known[c] for c in more]
        ids = np.frombuffer(b"".join(blobs), self.kind)
        count = np.array([len(x) for x in blobs], np.int64) // ids.itemsize
        start = self.used + np.r_[0, np.cumsum(count)[:-1]]
        while self.used + len(ids) > len(self.flat):
            self.flat = np.r_[self.flat, np.zeros(len(self.flat), self.kind)]
        self.flat[self.used : self.used + len(ids)] = ids
        self.used += len(ids)
        keys = np.r_[hashes, np.fromiter(map(hash, more), np.int64, len(more))]
        order = np.argsort(keys, kind="stable")
        place = np.searchsorted(self.keys, keys[order])
        self.keys, self.start, self.count = (np.insert(old, place, add[order]) for old, add in ((self.keys, keys), (self.start, start), (self.count, count.astype(np.int32))))

    def _core(self, piece: str) -> tuple[str, ...]:
        if not self.splits or not piece or not (piece.isascii() or max(piece) < "\u0130"):
            return (piece,)
        low = piece.lower()
        return (low[:-1], low[-1]) if low[-1] in ".,!" and low[-2:-1].isalpha() else (low,)

    def _encode(self, new: list[str], known: dict[str, bytes]) -> None:
        plain = [p for p in new if self.mark not in p] if self.mark else []
        for piece in new if not self.mark else [p for p in new if self.mark in p]:
            known[piece] = self._ids(piece)
        for at in range(0, len(plain), TOGETHER):
            some = plain[at : at + TOGETHER]
            ids = np.array(self.tokenizer.encode(self.mark.join(some), add_special_tokens=False).ids, self.kind)
            stops = np.flatnonzero(ids == self.mark_id)
            data, width, a = ids.tobytes(), ids.itemsize, 0
            if len(stops) != len(some) - 1:
                known.update((p, self._ids(p)) for p in some)
                continue
            for piece, stop in zip(some, [*stops.tolist(), len(ids)]):
                known[piece] = data[a * width : stop * width]
                a = stop + 1

    def encode(self, texts: list[str | None]) -> tuple[np.ndarray, np.ndarray]:
        """All ids, each text's followed by the end id, and how many ids there are up to each text's end."""
        split = [(t or "").replace("\n", " ").split(" ") for t in texts]
        pieces = list(chain.from_iterable(split))
        hashes = np.fromiter(map(hash, pieces), np.int64, len(pieces))
        before = self.keys, self.start, self.count, self.used
        order = np.argsort(hashes)
        ordered = hashes[order]
        new = np.r_[True, ordered[1:] != ordered[:-1]]
        each, first = ordered[new], order[new]  # distinct pieces in the table's order: the look-ups run along it
        at, found = self._find(each)
        if not found.all():
            self._learn([pieces[i] for i in first[~found].tolist()], each[~found])
            at, _ = self._find(each)
        which = np.empty(len(order), np.int64)
        which[order] = np.cumsum(new) - 1
        ends = np.cumsum([len(p) for p in split])
        start, count = np.insert(self.start[at][which], ends, 0), np.insert(self.count[at][which], ends, 1).astype(np.int64)
        upto = np.cumsum(count)
        ids = self.flat[np.repeat(start - (upto - count), count) + np.arange(upto[-1])]
        if len(self.keys) > MOST_PIECES:
            self.keys, self.start, self.count, self.used = before
        return ids, upto[ends + np.arange(len(ends))]


def _folds_case_and_parts_marks(vocabulary: str) -> bool:
    """Whether the file says that case is folded, and that runs of letters are words apart from all marks."""
    with open(vocabulary, encoding="utf-8") as f:
        said = json.load(f)
    steps = lambda x, k: [x, *(y for z in x.get(k, []) for y in steps(z, k))] if x else []
    folds = any(x.get("type") == "Lowercase" for x in steps(said.get("normalizer"), "normalizers"))
    splits = [x["pattern"].get("Regex", "") for x in steps(said.get("pre_tokenizer"), "pretokenizers") if x.get("type") == "Split"]
    return folds and any("[\\p{L}]+" in p and "[^\\s\\p{L}\\p{N}]+" in p for p in splits)


def write_tokens(docs: DataFrame, root: str, vocabulary: str | None = None, end_id: int = END_ID) -> list:
    """Writes all documents under root in ascending doc_id order; returns the manifest, a row per part.

    Null texts count as empty and still have the end id; null ids come first. Repeated rows are written as
    often as they occur; other columns are not looked at; an empty table has no parts. A part that is computed again after a loss gets new names, and the manifest lists
    the files of the try that ended.
    """
    vocabulary = vocabulary or default_vocabulary()
    if (path := _local(root)) is not None:
        os.makedirs(path, exist_ok=True)

    def write(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        from pyspark import TaskContext

        part = TaskContext.get().partitionId()
        name, ends, ids, total, nulls = f"{part:06d}-{uuid.uuid4().hex[:12]}", [], [], 0, 0
        encoder = worker_cache(f"pieces {vocabulary} {end_id}", lambda: PieceEncoder(vocabulary, end_id))
        out = None
        for batch in batches:
            texts = [t if isinstance(t, str) else None for t in batch["text"]]
            out = out or _open(root, f"{name}.ids", "wb")
            for a, b in parts(texts, 1_000_000):
                found, upto = encoder.encode(texts[a:b])
                out.write(found.tobytes())
                ends.append((total + upto).astype("<u8"))
                total = int(ends[-1][-1])
            nulls += int(batch["doc_id"].isna().sum())
            ids.append(batch["doc_id"].fillna(0).to_numpy("<i8"))
        if out is None:
            return
        out.close()
        for suffix, arrays in (("ends", ends), ("docs", ids)):
            with _open(root, f"{name}.{suffix}", "wb") as f:
                f.write(np.concatenate(arrays).tobytes())
        yield pd.DataFrame({"part": [part], "name": [name], "kind": [encoder.kind], "docs": [sum(map(len, ids))], "null_ids": [nulls], "tokens": [total]})

    placed = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").repartitionByRange("doc_id").sortWithinPartitions("doc_id", "text")
    return sorted(placed.mapInPandas(tidied(write), MANIFEST).collect())  # a row per part, whatever the documents


def read_tokens(spark: SparkSession, root: str, manifest: list) -> DataFrame:
    """doc_id, start, n_tokens, ids_crc32 of each document, from the memory-mapped files alone."""
    bases = np.cumsum([0, *(m.tokens for m in manifest)]).tolist()
    files = spark.createDataFrame([(m.name, m.kind, m.null_ids, b) for m, b in zip(manifest, bases)], "name string, kind string, null_ids long, base long")

    def read(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            for name, kind, nulls, base in batch.itertuples(index=False):
                ids, ends, docs = (_mapped(root, f"{name}.{s}", k) for s, k in (("ids", kind), ("ends", "<u8"), ("docs", "<i8")))
                bounds = np.concatenate([np.zeros(1, np.int64), ends.astype(np.int64)])
                for at in range(0, len(docs), 20_000):
                    to = min(len(docs), at + 20_000)
                    sums = [zlib.crc32(ids[a:b].astype("<u4")) for a, b in zip(bounds[at:to].tolist(), bounds[at + 1 : to + 1].tolist())]
                    key = pd.array(np.array(docs[at:to]), "Int64")
                    key[: max(0, nulls - at)] = pd.NA
                    yield pd.DataFrame({"doc_id": key, "start": base + bounds[at:to], "n_tokens": np.diff(bounds[at : to + 1]), "ids_crc32": sums})

    return files.repartition(max(1, len(manifest))).mapInPandas(tidied(read), "doc_id long, start long, n_tokens long, ids_crc32 long")


def tokenise(docs: DataFrame, root: str | None = None, vocabulary: str | None = None) -> DataFrame:
    """Writes the files into root (by default a new folder of the shared scratch space) and reads them back."""
    root = root or scratch_path(docs.sparkSession, "tokens")
    return read_tokens(docs.sparkSession, root, write_tokens(docs, root, vocabulary))


def op9_token_files(spark, sf_dir):
    return tokenise(spark.read.parquet(f"{sf_dir}/documents.parquet"))
