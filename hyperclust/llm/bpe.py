"""Byte-pair encoding and decoding with forced-boundary splitting."""

from __future__ import annotations

import hashlib
import heapq
import json
from collections.abc import Iterator
from itertools import chain, repeat

import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hyperclust.llm.arrow import mapped

#: Fixed values of the byte-level format: the split pattern of the vocabulary
#: and the printable bytes that stand for themselves in its token strings.
_PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"
_PRINTABLE = ((0x21, 0x7E), (0xA1, 0xAC), (0xAE, 0xFF))
#: Pieces remembered by a worker before those not met again are dropped: about 300 bytes each, at most twice so many.
_REMEMBERED = 250_000
_REMEMBERED_LENGTH = 40
#: Fragments above this many bytes are merged through a heap.
_LONG = 64
_NONE = 1 << 30


def byte_symbols() -> list[str]:
    """The character that stands for each byte in a byte-level vocabulary."""
    own = [b for low, high in _PRINTABLE for b in range(low, high + 1)]
    rest = [b for b in range(256) if b not in set(own)]
    table = {b: chr(b) for b in own} | {b: chr(256 + i) for i, b in enumerate(rest)}
    return [table[b] for b in range(256)]


class BytePairs:
    """The merges of a vocabulary, on token ids."""

    def __init__(self, vocab: dict[str, int], merges: list) -> None:
        #: rank of each pair of ids that merges, and the id that each rank makes
        self.rank: dict[tuple[int, int], int] = {}
        self.made: list[int] = []
        for rank, merge in enumerate(merges):
            left, right = merge if isinstance(merge, list) else merge.split(" ")
            self.rank.setdefault((vocab[left], vocab[right]), rank)
            self.made.append(vocab[left + right])

    def merge(self, parts: list[int]) -> list[int]:
        """``parts`` after all merges: the one of least rank first, the leftmost of equals."""
        if len(parts) > _LONG:
            return self._merge_long(parts)
        of, made = self.rank.get, self.made
        ranks = list(map(of, zip(parts, parts[1:], strict=False), repeat(_NONE)))
        while ranks:
            least = min(ranks)
            if least == _NONE:
                break
            i = ranks.index(least)
            parts[i : i + 2] = [made[least]]
            del ranks[i]
            if i < len(ranks):
                ranks[i] = of((parts[i], parts[i + 1]), _NONE)
            if i:
                ranks[i - 1] = of((parts[i - 1], parts[i]), _NONE)
        return parts

    def _merge_long(self, parts: list[int]) -> list[int]:
        """As ``merge``, with a heap and linked neighbours: n log n for a fragment of any length."""
        of, n = self.rank.get, len(parts)
        after, before = [*range(1, n), -1], [-1, *range(n - 1)]
        heap = [(r, i, parts[i], parts[i + 1]) for i in range(n - 1) if (r := of((parts[i], parts[i + 1]))) is not None]
        heapq.heapify(heap)
        while heap:
            rank, i, left, right = heapq.heappop(heap)
            j = after[i]
            if parts[i] != left or j < 0 or parts[j] != right:
                continue
            parts[i], parts[j] = self.made[rank], -1
            after[i] = k = after[j]
            if k >= 0:
                before[k] = i
            for a, b in ((before[i], i), (i, k)):
                if a >= 0 and b >= 0 and (r := of((parts[a], parts[b]))) is not None:
                    heapq.heappush(heap, (r, a, parts[a], parts[b]))
        return [p for p in parts if p >= 0]


class ByteBpe:
    """Encoder and decoder of one byte-level BPE vocabulary file.

    A pair of neighbouring bytes that occurs inside no token of the vocabulary
    can never be covered by one token, so no merge crosses it.  Cutting a piece
    at each such pair leaves fragments whose merges don't touch each other;
    they are encoded one by one and their ids put together.
    """

    def __init__(self, path: str) -> None:
        with open(path, encoding="utf-8") as file:
            spec = json.load(file)
        symbols = byte_symbols()
        value = {s: b for b, s in enumerate(symbols)}
        raw = {bytes(value[c] for c in token): i for token, i in spec["model"]["vocab"].items()}
        self.ids: dict[bytes, int] = raw
        self.single = [raw[bytes((b,))] for b in range(256)]
        self.added = {t["content"]: t["id"] for t in spec["added_tokens"]}
        self.bytes_of: dict[int, bytes] = {i: t for t, i in raw.items()} | {i: t.encode() for t, i in self.added.items()}
        self.pairs = BytePairs(spec["model"]["vocab"], spec["model"]["merges"])
        inside = {t[i : i + 2] for t in raw for i in range(len(t) - 1)}
        self.joinable = bytearray(65536)
        for pair in inside:
            self.joinable[pair[0] << 8 | pair[1]] = 1
        self.pattern = regex.compile(_PATTERN)
        self.special = regex.compile("(" + "|".join(map(regex.escape, sorted(self.added, key=len, reverse=True))) + ")") if self.added else None
        self.names = {i: str(i) for i in self.bytes_of}
        self.known = _Remembered(self)

    def fragments(self, data: bytes) -> list[bytes]:
        """``data`` cut between bytes that no token holds side by side."""
        joinable, out, start = self.joinable, [], 0
        for i in range(1, len(data)):
            if not joinable[data[i - 1] << 8 | data[i]]:
                out.append(data[start:i])
                start = i
        out.append(data[start:])
        return out

    def merge(self, fragment: bytes) -> list[int]:
        """Ids of one fragment."""
        return self.pairs.merge([self.single[b] for b in fragment])

    def piece(self, text: str) -> list[int]:
        return [i for fragment in self.fragments(text.encode("utf-8")) for i in self.merge(fragment)]

    def encode(self, text: str) -> list[int]:
        """Ids of a whole text; a piece met before by the worker keeps its ids."""
        ids: list[int] = []
        for n, part in enumerate(self.special.split(text) if self.special else [text]):
            if n % 2:
                ids.append(self.added[part])
            else:
                ids.extend(chain.from_iterable(map(self.known.__getitem__, self.pattern.findall(part))))
        return ids

    def decode_bytes(self, ids: list[int]) -> bytes:
        return b"".join(map(self.bytes_of.__getitem__, ids))

    def decode(self, ids: list[int]) -> str:
        """Text of ``ids``, added tokens included; bytes that form no character are replaced."""
        return self.decode_bytes(ids).decode("utf-8", errors="replace")

    def digest(self, text: str) -> tuple[int, str, str]:
        """Number of ids, SHA-256 of the decimal ids joined by commas, SHA-256 of the decoded text."""
        ids = self.encode(text)
        joined = ",".join(map(self.names.__getitem__, ids)).encode()
        decoded = self.decode(ids).encode("utf-8")
        return len(ids), hashlib.sha256(joined).hexdigest(), hashlib.sha256(decoded).hexdigest()


class _Remembered(dict):
    """Ids of the pieces met so far; bounded in number and length.

    When it is full, its pieces become the older half in place of the last one;
    a piece met again comes back from there.  Words recur between tasks, so a
    worker keeps its memory for its next ones.
    """

    def __init__(self, bpe: ByteBpe) -> None:
        super().__init__()
        self.bpe = bpe
        self.older: dict[str, tuple[int, ...]] = {}

    def __missing__(self, piece: str) -> tuple[int, ...]:
        ids = self.older.get(piece)
        if ids is None:
            ids = tuple(self.bpe.piece(piece))
        if len(piece) <= _REMEMBERED_LENGTH:
            if len(self) >= _REMEMBERED:
                self.older = dict(self)
                self.clear()
            self[piece] = ids
        return ids


_LOADED: dict[str, ByteBpe] = {}


def loaded(path: str) -> ByteBpe:
    """The vocabulary at ``path``, read once by each worker."""
    if path not in _LOADED:
        _LOADED[path] = ByteBpe(path)
    return _LOADED[path]


def encode_documents(docs: DataFrame, path: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``(id, ids)``: the token ids of every whole text.

    One row per input row, repeated and null ids included.  Null and empty
    texts have no ids.  An added token's string in a text becomes its id, as
    the public library does.  The file at ``path`` must exist on every worker.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe = loaded(path)
        for batch in batches:
            ids = [bpe.encode(t or "") for t in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(ids, pa.list_(pa.int32()))], ["id", "ids"])

    thin = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text"))
    return mapped(thin, run, "id long, ids array<int>")


def decode_documents(encoded: DataFrame, path: str) -> DataFrame:
    """``(id, text)`` of ``(id, ids)``; null ids give an empty text."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe = loaded(path)
        for batch in batches:
            texts = [bpe.decode(ids or []) for ids in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(texts, pa.string())], ["id", "text"])

    return mapped(encoded.select("id", "ids"), run, "id long, text string")


def round_trip_digests(docs: DataFrame, path: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``(id, n_tokens, ids_sha256, decoded_sha256)`` of every whole text, one row per input row."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe = loaded(path)
        for batch in batches:
            out = [bpe.digest(t or "") for t in batch.column(1).to_pylist()]
            n, ids, text = zip(*out, strict=True) if out else ((), (), ())
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), pa.array(n, pa.int64()), pa.array(ids, pa.string()), pa.array(text, pa.string())],
                ["id", "n_tokens", "ids_sha256", "decoded_sha256"],
            )

    thin = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text"))
    return mapped(thin, run, "id long, n_tokens long, ids_sha256 string, decoded_sha256 string")
