"""Bounded-space online packing of token ids into sequences of one length.

A text's ids and a closing id are cut into pieces of at most ``length``. Each partition keeps a fixed number of open
windows; a piece goes where it leaves the least room, and when it fits nowhere the fullest window is emitted and a new
one opened. The windows open at a partition's end are leftovers: their pieces are packed again, largest first, over
``fan`` partitions at a time, level by level, so no task ever holds the leftovers of all partitions.

Defined cases: a null or empty text is its closing id alone; a text of any length is cut into whole windows and a rest;
repeated rows are packed as often as they stand in the table; an empty table gives an empty result; columns beyond id
and text don't travel. Sequences are padded to ``length`` by whoever writes them out.
"""

from __future__ import annotations

import json
import re
import zlib
from bisect import bisect_right, insort
from dataclasses import dataclass, field
from functools import lru_cache

import numpy as np
import pyarrow as pa
import regex
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .bpe import CACHE, GROUP, PieceCache, grouped_ids, keyed_texts, pair_index, spread
from .common import released, settle

LENGTH, OPEN_WINDOWS, FAN, CLOSING_ID = 4096, 64, 32, 2
#: Words cut into pieces at once.
WORDS = 50_000
# The word tokenizer's steps and piece pattern as its file states them; the pattern as used here, with the
# line feed that stands between words.
RULES = (["NFC", "Replace", "Lowercase"], ["Split", "ByteLevel"])
SPLIT = r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"
PIECE = regex.compile(r"'s|'t|'re|'ve|'m|'ll|'d|\p{L}+|\p{N}|[^\s\p{L}\p{N}]+|\n").findall
#: Words for the library: with characters from U+0250 on, or what may begin an added token.
ODD = re.compile(rb"[\xca-\xff]|\xc9[\x90-\xbf]|<\|")


@dataclass(eq=False)
class Window:
    number: int
    used: int = 0
    held: list = field(default_factory=list)


class OnlinePacker:
    """Best fit into at most ``windows`` open windows, which are kept in the order of what they hold, so that placing an
    item takes a binary search."""

    def __init__(self, length: int = LENGTH, windows: int = OPEN_WINDOWS):
        self.length, self.windows = length, windows
        self.order: list[tuple[int, int, Window]] = []  # (used, -number, window)
        self.begun = 0

    @property
    def open(self) -> list[Window]:
        return [w for _, _, w in self.order]

    def put(self, size: int, item) -> list[Window]:
        """Places an item; gives the windows that are done: one emitted to make room, one that the item filled."""
        done = []
        at = bisect_right(self.order, self.length - size, key=lambda x: x[0]) - 1  # the fullest that it fits
        if at >= 0:
            best = self.order.pop(at)[2]
        else:
            if len(self.order) >= self.windows and size < self.length:
                done.append(self.order.pop()[2])
            best = Window(self.begun)
            self.begun += 1
        best.held.append((item, best.used))
        best.used += size
        if best.used == self.length:
            done.append(best)
        else:
            insort(self.order, (best.used, -best.number, best))
        return done


@lru_cache(maxsize=4)
def library(path: str):
    """The tokenizers library's tokenizer, once for a worker."""
    from tokenizers import Tokenizer

    tokenizer = Tokenizer.from_file(path)
    tokenizer.no_truncation()
    tokenizer.no_padding()
    return tokenizer


@lru_cache(maxsize=4)
def check_rules(path: str) -> None:
    """The rules by which words are lowered and cut here must be those of the tokenizer file."""
    with open(path, encoding="utf-8") as f:
        told = json.load(f)
    steps = [told[k][n] if told.get(k) and n in told[k] else [] for k, n in (("normalizer", "normalizers"), ("pre_tokenizer", "pretokenizers"))]
    if tuple([x["type"] for x in part] for part in steps) != RULES or steps[1][0]["pattern"] != {"Regex": SPLIT}:
        raise ValueError(f"{path} lowers or cuts words by other rules than this encoder")


class WordEncoder:
    """Ids of words that are free of ASCII white space, as the tokenizers library gives them. Texts are cut at ASCII white
    space, which the tokenizer drops, so the ids of the words end to end are those of the text. Words of characters below
    U+0250 are NFC already and are lowered and cut here, their distinct pieces encoded through a pair index; all other
    words, and those that may hold an added token, go through the library itself."""

    def __init__(self, path: str, limit: int = CACHE):
        check_rules(path)
        self.tokenizer = library(path)
        model = pair_index(path)
        self.pieces = PieceCache(lambda pieces: model.encode([p.encode() for p in pieces]), limit)

    def __call__(self, words: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """Words are lowered and cut as one text, with line feeds between, some at a time; the pieces of all are encoded
        together."""
        noted, counts, others, odd = [], [], [], np.zeros(len(words), bool)
        for i in range(0, len(words), WORDS):
            some = words[i : i + WORDS]
            joined = b"\n".join(some)
            if ODD.search(joined):
                far = np.fromiter((ODD.search(w) is not None for w in some), bool, len(some))
                odd[i : i + WORDS] = far
                others += [e.ids for e in self.tokenizer.encode_batch_fast([w.decode() for w, o in zip(some, far, strict=True) if o], add_special_tokens=False)]
                some = [w for w, o in zip(some, far, strict=True) if not o]
                joined = b"\n".join(some)
            if some:
                at, _ = self.pieces.note([["\n"], PIECE(joined.decode().lower()), ["\n"]])
                ends = np.flatnonzero(at == self.pieces.index["\n"])
                counts.append(np.diff(ends) - 1)
                noted.append(np.delete(at, ends))
        flat, size = self.pieces.ids(np.concatenate(noted), np.concatenate(counts)) if noted else (np.zeros(0, np.int32), np.zeros(0, np.int64))
        self.pieces.trim()
        if not others:
            return flat, size
        flat = np.concatenate([flat, np.array([i for x in others for i in x], np.int32)])
        sizes = np.concatenate([size, np.fromiter(map(len, others), np.int64, len(others))])
        start = np.cumsum(sizes) - sizes
        order = np.argsort(np.concatenate([np.flatnonzero(~odd), np.flatnonzero(odd)]), kind="stable")
        return spread(flat, start[order], sizes[order]), sizes[order]


ROW = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, task long, sequence_id long, offset long, closed boolean"


def pack(docs: DataFrame, path: str, length: int = LENGTH, windows: int = OPEN_WINDOWS, fan: int = FAN, id_col: str = "doc_id", text: str = "text", group: int = GROUP, cache: int = CACHE) -> DataFrame:
    """A row for each piece: doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset. ``group``: characters of
    text encoded together; ``cache``: words kept with their ids. Fewer of either take less memory and more time."""
    schema = T.StructType.fromDDL(ROW)
    names = schema.fieldNames()

    def encoded(batches):
        import os

        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        for key, ids in grouped_ids(keyed_texts(batches), lambda t: t.encode().split(), PieceCache(WordEncoder(path, cache), cache), group):
            yield key, np.append(ids, CLOSING_ID).astype("<u4")

    def first(batches):
        task = TaskContext.get().partitionId()
        packer, rows = OnlinePacker(length, windows), []
        add = lambda w, closed: rows.extend((*piece, task, (task << 32) + w.number, at, closed) for piece, at in w.held)
        for key, ids in encoded(batches):
            for start in range(0, len(ids), length):
                part = ids[start : start + length]
                for w in packer.put(len(part), (key, start, len(part), zlib.crc32(part.tobytes()), len(ids))):
                    add(w, True)
            if len(rows) > 20_000:
                yield _batch(rows, names)
                rows.clear()
        for w in packer.open:
            add(w, False)
        if rows:
            yield _batch(rows, names)

    slim = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text).cast("string").alias("text"))
    level = settle(slim.mapInArrow(released(first), schema), "packed")
    done = [level.filter("closed")]
    tasks = (level.agg(F.max("task")).first()[0] or 0) + 1
    step = 0
    while tasks > 1:
        step += 1
        last, group = tasks <= fan, F.floor(F.col("task") / fan).cast("long")
        level = settle(level.filter("not closed").withColumn("task", group).groupBy("task").applyInArrow(_merger(step, last, length, windows), schema), "merged")
        done.append(level.filter("closed"))
        tasks = -(-tasks // fan)
    done.append(level.filter("not closed"))
    out = done[0]
    for d in done[1:]:
        out = out.unionByName(d)
    return out.select("doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset")


def _merger(step: int, last: bool, length: int, windows: int):
    def merge(rows: pa.Table) -> pa.Table:
        task = rows.column("task")[0].as_py()
        order = [("length", "descending"), *((c, "ascending") for c in ("doc_id", "start", "sequence_id", "offset"))]
        rows = rows.sort_by(order)
        packer, sequence, offset, closed = OnlinePacker(length, len(rows) if last else 4 * windows), [0] * len(rows), [0] * len(rows), [True] * len(rows)
        done = []
        for i, size in enumerate(rows.column("length").to_pylist()):
            done += packer.put(size, i)
        left = packer.open  # by rising fill; all but the emptiest windows are full enough to go
        for w, ends in [*((w, True) for w in done), *((w, last or i >= windows) for i, w in enumerate(left))]:
            for i, at in w.held:
                sequence[i], offset[i], closed[i] = (step << 56) + (task << 32) + w.number, at, ends
        made = {"task": [task] * len(rows), "sequence_id": sequence, "offset": offset, "closed": closed}
        for name, values in made.items():
            at = rows.schema.get_field_index(name)
            rows = rows.set_column(at, rows.schema.field(at), [pa.array(values, rows.schema.field(at).type)])
        return rows

    return merge


def _batch(rows: list, names: list[str]) -> pa.RecordBatch:
    columns = list(zip(*rows, strict=True))
    return pa.RecordBatch.from_arrays([*[pa.array(c, pa.int64()) for c in columns[:-1]], pa.array(columns[-1], pa.bool_())], names=names)
