"""Byte-pair encoding by a pair occurrence index over a partition's distinct pieces, and decoding.

The pieces of a batch of texts are laid out as one array of symbols. The index maps every adjacent pair with a merge
rank to all its positions; the active ranks are applied in ascending order, each to all its positions at once, and the
lists of the pairs to the left and right of a merge are updated. A merge only makes pairs of higher rank than its own,
so one ascending pass does the work. Ids of pieces are kept over batches up to ``CACHE`` pieces, then begun anew, so
memory doesn't follow the partition.

Defined cases: a null or empty text has no ids and decodes to the empty text; a text of any length is cut into pieces by
the pattern alone; the strings of added tokens inside a text become those tokens, as the tokenizers library has it by
default; repeated rows give repeated results; an empty table gives an empty result.
"""

from __future__ import annotations

import hashlib
import heapq
import json
from functools import lru_cache
from itertools import chain, islice

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_schema
from pyspark.sql.types import StructType

# Fixed value: the piece pattern of byte-level tokenizers.
BYTE_PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"
#: Distinct pieces kept with their ids; characters of text cut into pieces at once, and encoded at once.
CACHE, CHARS, GROUP = 400_000, 1_000_000, 16_000_000


def byte_alphabet() -> list[str]:
    """The printable character that stands for each byte: itself where it is printable, else the next above 255."""
    shown = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    hidden = iter(range(256, 512))
    return [chr(b) if b in set(shown) else chr(next(hidden)) for b in range(256)]


class PairIndex:
    """Encodes pieces with the merges of a tokenizer file."""

    def __init__(self, path: str):
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        model, alphabet = spec["model"], byte_alphabet()
        vocab, tail = model["vocab"], model.get("end_of_word_suffix") or ""
        self.added = {t["content"]: t["id"] for t in spec["added_tokens"]}
        self.width = max([*vocab.values(), *self.added.values()]) + 1
        self.byte_ids = np.array([vocab.get(c, -1) for c in alphabet], np.int32)
        self.tail_ids = np.array([vocab.get(c + tail, -1) for c in alphabet], np.int32)
        merges = [m.split(" ") if isinstance(m, str) else m for m in model["merges"]]
        self.left = np.array([vocab[a] for a, _ in merges], np.int64)
        self.right = np.array([vocab[b] for _, b in merges], np.int64)
        self.made = np.array([vocab[a + b] for a, b in merges], np.int64)
        keys = self.left * self.width + self.right
        self.order = np.argsort(keys, kind="stable")
        self.keys = keys[self.order]
        self.rank_of = dict(zip(keys.tolist(), range(len(keys)), strict=True))
        back = {c: b for b, c in enumerate(alphabet)}
        self.bytes_of = [b""] * self.width
        for token, i in vocab.items():
            body = token.removesuffix(tail) if tail else token
            self.bytes_of[i] = bytes(back[c] for c in body) if all(c in back for c in body) else token.encode()
        for token, i in self.added.items():
            self.bytes_of[i] = token.encode()
        self.byte_len = np.array([len(b) for b in self.bytes_of], np.int64)
        self.byte_at = np.concatenate([[0], np.cumsum(self.byte_len)])
        self.byte_flat = np.frombuffer(b"".join(self.bytes_of), np.uint8)

    def key(self, a, b):
        return np.int64(self.width) * a + b

    def ranks(self, keys: np.ndarray) -> np.ndarray:
        at = np.minimum(np.searchsorted(self.keys, keys), len(self.keys) - 1)
        return np.where(self.keys[at] == keys, self.order[at], -1)

    def encode(self, pieces: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all pieces, laid end to end, and how many each has. Pieces aren't empty."""
        size = np.array([len(p) for p in pieces], np.int64)
        if not len(size):
            return np.zeros(0, np.int64), size
        end = np.cumsum(size)
        raw = np.frombuffer(b"".join(pieces), np.uint8)
        sym = self.byte_ids[raw]
        sym[end - 1] = self.tail_ids[raw[end - 1]]
        n = len(sym)
        after, before = np.arange(1, n + 1, dtype=np.int32), np.arange(-1, n - 1, dtype=np.int32)
        after[end - 1] = -1
        before[end - size] = -1
        waiting: dict[int, list[np.ndarray]] = {}
        active: list[int] = []

        def note(at: np.ndarray, keys: np.ndarray) -> None:
            if len(at) <= 12:
                for p, k in zip(at.tolist(), keys.tolist(), strict=True):
                    r = self.rank_of.get(k)
                    if r is not None:
                        if r not in waiting:
                            waiting[r] = []
                            heapq.heappush(active, r)
                        waiting[r].append(np.array([p]))
                return
            rank = self.ranks(keys)
            have = np.flatnonzero(rank >= 0)
            if not len(have):
                return
            have = have[np.argsort(rank[have], kind="stable")]
            ranks, places = rank[have], at[have]
            cuts = np.flatnonzero(np.diff(ranks)) + 1
            for r, part in zip(ranks[np.concatenate([[0], cuts])].tolist(), np.split(places, cuts), strict=True):
                if r not in waiting:
                    waiting[r] = []
                    heapq.heappush(active, r)
                waiting[r].append(part)

        start = np.flatnonzero(after >= 0).astype(np.int32)
        note(start, self.key(sym[start], sym[start + 1]))
        while active:
            r = heapq.heappop(active)
            parts = waiting.pop(r)
            a, b, new = self.left[r], self.right[r], self.made[r]
            at = parts[0]
            if len(parts) > 1 or a == b:
                at = np.sort(np.concatenate(parts))
                at = at[np.concatenate([[True], at[1:] != at[:-1]])]
            follow = after[at]
            good = (sym[at] == a) & (follow >= 0) & (sym[follow] == b)
            at = at[good]
            if not len(at):
                continue
            if a == b and len(at) > 1:  # in a run of one symbol, every other place
                linked = np.concatenate([[False], after[at[:-1]] == at[1:]])
                i = np.arange(len(at))
                at = at[(i - np.maximum.accumulate(np.where(linked, 0, i))) % 2 == 0]
            gone = after[at]
            beyond = after[gone]
            sym[at], sym[gone], after[at] = new, -1, beyond
            on = beyond >= 0
            before[beyond[on]] = at[on]
            prior = before[at]
            has = prior >= 0
            prior = prior[has]
            right_at, right_of = at[on], beyond[on]
            note(np.concatenate([prior, right_at]), np.concatenate([self.key(sym[prior], new), self.key(new, sym[right_of])]))
        alive = sym >= 0
        counts = np.add.reduceat(alive, end - size)
        return sym[alive], counts

    def decode(self, ids: np.ndarray) -> bytes:
        return spread(self.byte_flat, self.byte_at[ids], self.byte_len[ids]).tobytes()


def spread(flat: np.ndarray, start: np.ndarray, size: np.ndarray) -> np.ndarray:
    """The slices flat[start : start + size], end to end."""
    total = int(size.sum())
    if not total:
        return flat[:0]
    size_on = size > 0
    start, size = start[size_on], size[size_on]
    step = np.ones(total, np.int64)
    step[0] = start[0]
    ends = np.cumsum(size)[:-1]
    step[ends] = start[1:] - (start[:-1] + size[:-1] - 1)
    return flat[np.cumsum(step)]


class Places(dict):
    """Numbers keys from 0 as they are first met."""

    def __missing__(self, key) -> int:
        self[key] = place = len(self)
        return place


class PieceCache:
    """Ids of pieces, encoded once for all texts of a partition."""

    def __init__(self, encode, limit: int = CACHE):
        self.encode, self.limit = encode, limit
        self.clear()

    def clear(self) -> None:
        self.index = Places()
        self.flat, self.size, self.start = np.zeros(0, np.int32), np.zeros(0, np.int64), np.zeros(0, np.int64)

    def note(self, texts: list[list]) -> tuple[np.ndarray, np.ndarray]:
        """texts: the pieces of each text. Gives the index of every piece, end to end, and how many each text has; pieces
        not met before are encoded with the next ``ids``."""
        counts = np.fromiter(map(len, texts), np.int64, len(texts))
        return np.fromiter(map(self.index.__getitem__, chain.from_iterable(texts)), np.int32, int(counts.sum())), counts

    def ids(self, at: np.ndarray, counts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """All ids of noted texts end to end, and how many each text has."""
        if len(self.index) > len(self.size):
            ids, size = self.encode(list(islice(self.index, len(self.size), None)))
            self.start = np.concatenate([self.start, len(self.flat) + np.cumsum(size) - size])
            self.flat, self.size = np.concatenate([self.flat, ids.astype(np.int32)]), np.concatenate([self.size, size])
        upto = np.concatenate([[0], np.cumsum(self.size[at])])
        return spread(self.flat, self.start[at], self.size[at]), np.diff(upto[np.concatenate([[0], np.cumsum(counts)])])

    def trim(self) -> None:
        """Begins a cache that has grown large anew; for when no noted text waits."""
        if len(self.index) > self.limit:
            self.clear()


def grouped_ids(batches, cut, cache: PieceCache, group: int = GROUP):
    """(key, ids) of each row of (keys, texts) batches. Pieces are noted a few million characters of text at a time, and
    encoded together for ``group`` characters, since a pass over the active ranks costs the same for few pieces."""
    waiting, held = [], 0

    def flush():
        for keys, at, counts in waiting:
            flat, size = cache.ids(at, counts)
            yield from zip(keys, np.split(flat, np.cumsum(size)[:-1]), strict=True)
        waiting.clear()
        cache.trim()

    for keys, texts in batches:
        for i, j in portions(texts):
            waiting.append((keys[i:j], *cache.note([cut(t) for t in texts[i:j]])))
            held += sum(map(len, texts[i:j]))
            if held >= group:
                yield from flush()
                held = 0
    yield from flush()


@lru_cache(maxsize=4)
def pair_index(path: str) -> PairIndex:
    return PairIndex(path)


class ByteEncoder:
    """Texts to ids and back with a byte-level tokenizer file."""

    def __init__(self, path: str):
        self.model = pair_index(path)
        self.find = regex.compile(BYTE_PATTERN).findall
        self.special = regex.compile("(" + "|".join(regex.escape(t) for t in sorted(self.model.added, key=len, reverse=True)) + ")") if self.model.added else None
        self.cache = PieceCache(self._encode)

    def _encode(self, pieces: list) -> tuple[np.ndarray, np.ndarray]:
        """A piece is a string, or the id of an added token."""
        plain = [p.encode() for p in pieces if isinstance(p, str)]
        ids, size = self.model.encode(plain)
        if len(plain) == len(pieces):
            return ids, size
        groups = iter(np.split(ids, np.cumsum(size)[:-1]) if plain else [])
        parts = [next(groups) if isinstance(p, str) else np.array([p]) for p in pieces]
        return np.concatenate(parts), np.array([len(p) for p in parts], np.int64)

    def pieces(self, text: str) -> list:
        if not self.special or not self.special.search(text):
            return self.find(text)
        out: list = []
        for i, part in enumerate(self.special.split(text)):
            out.extend([self.model.added[part]] if i % 2 else self.find(part))
        return out

    def encode(self, texts: list[str]) -> list[np.ndarray]:
        return [ids for _, ids in grouped_ids([(texts, texts)], self.pieces, self.cache)]

    def decode(self, ids: np.ndarray) -> str:
        return self.model.decode(ids).decode("utf-8", "replace")


def keyed_texts(batches, rows: int = 512):
    """(keys, texts) of Arrow batches of two columns, some rows at a time, null texts as empty ones."""
    for b in batches:
        for i in range(0, b.num_rows, rows):
            part = b.slice(i, rows)
            yield part.column(0).to_pylist(), [t or "" for t in part.column(1).to_pylist()]


def portions(texts: list, chars: int = CHARS):
    """Slices of a list of texts of some total length each."""
    begin, held = 0, 0
    for i, t in enumerate(texts):
        if held and held + len(t) > chars:
            yield begin, i
            begin, held = i, 0
        held += len(t)
    if begin < len(texts):
        yield begin, len(texts)


def encode_texts(df: DataFrame, path: str, id_col: str = "doc_id", text: str = "text") -> DataFrame:
    """(id_col, ids array<int>, decoded string): ids of each text, and the text decoded from them."""
    return _mapped(df, path, id_col, text, "ids array<int>, decoded string", lambda ids, back: (ids.astype(np.int32), back))


def encode_digests(df: DataFrame, path: str, id_col: str = "doc_id", text: str = "text") -> DataFrame:
    """(id_col, n_tokens, ids_sha256, decoded_sha256): digests of what encode_texts gives, so that no ids leave the task."""
    digest = lambda ids, back: (len(ids), hashlib.sha256(ids.astype("<u4").tobytes()).hexdigest(), hashlib.sha256(back.encode("utf-8")).hexdigest())
    return _mapped(df, path, id_col, text, "n_tokens long, ids_sha256 string, decoded_sha256 string", digest)


def _mapped(df: DataFrame, path: str, id_col: str, text: str, schema: str, make) -> DataFrame:
    def work(batches):
        encoder = ByteEncoder(path)
        rows: list = []
        for key, ids in grouped_ids(keyed_texts(batches), encoder.pieces, encoder.cache):
            rows.append((key, *make(ids, encoder.decode(ids))))
            if len(rows) >= 1000:
                yield batch(rows)
                rows = []
        if rows:
            yield batch(rows)

    def batch(rows: list) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array(c, type=f.type) for c, f in zip(zip(*rows, strict=True), fields, strict=True)], names=[f.name for f in fields])

    made = StructType.fromDDL(schema)
    slim = df.select(F.col(id_col), F.col(text).cast("string"))
    schema = StructType([slim.schema[0], *made.fields])
    fields = list(to_arrow_schema(schema))
    return slim.mapInArrow(work, schema)
