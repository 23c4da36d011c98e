"""Byte-level BPE: encoding by a heap of merge ranks over a linked symbol list.

A model is a public tokenizer file (JSON with a vocabulary, merges and added
tokens); its path is a parameter, the driver reads it and broadcasts it. Texts
are cut at added tokens, then by the split pattern, then merged within a piece:
the heap holds (rank, place) of mergeable neighbours, and an entry whose symbols
have changed since is skipped. Decoding concatenates vocabulary bytes.

Defined results: null texts are empty and have no ids; repeated rows are each
encoded; an empty table gives no row; extra columns take no part. A worker holds
one batch of texts and a bounded piece cache.
"""

from __future__ import annotations

import hashlib
import heapq
import json
from array import array

import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .text import text_of

#: Fixed value: the split pattern of the public byte-level model.
PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"
#: Pieces whose ids a worker keeps, and the longest that it keeps.
CACHE, CACHE_CHARS = 1 << 18, 48


def byte_names() -> list[str]:
    """The character that stands for each byte: itself if printable, else the next free one from 256 on."""
    plain = {*range(ord("!"), ord("~") + 1), *range(0xA1, 0xAD), *range(0xAE, 0x100)}
    spare = iter(range(256, 512))
    return [chr(b if b in plain else next(spare)) for b in range(256)]


class Bpe:
    def __init__(self, model: bytes):
        spec = json.loads(model)
        kind = (spec["model"]["type"], (spec.get("pre_tokenizer") or {}).get("type"), spec.get("normalizer"))
        if kind != ("BPE", "ByteLevel", None) or spec["pre_tokenizer"]["add_prefix_space"] or spec["model"].get("ignore_merges"):
            raise ValueError(f"not a plain byte-level BPE model: {kind}")
        vocab = spec["model"]["vocab"]
        names = byte_names()
        of = {c: b for b, c in enumerate(names)}
        self.bytes_of: dict[int, bytes] = {i: bytes(of[c] for c in t) for t, i in vocab.items()}
        self.byte_id = [vocab[c] for c in names]
        pairs = [tuple(m.split(" ")) if isinstance(m, str) else tuple(m) for m in spec["model"]["merges"]]
        self.merges = {(vocab[a], vocab[b]): (rank, vocab[a + b]) for rank, (a, b) in reversed(list(enumerate(pairs)))}
        self.added = {t["content"]: t["id"] for t in spec.get("added_tokens", [])}
        if any(t.get("lstrip") or t.get("rstrip") or t.get("single_word") for t in spec.get("added_tokens", [])):
            raise ValueError("added tokens that take white space or whole words only are not supported")
        self.bytes_of |= {i: t.encode() for t, i in self.added.items()}
        self._cut = regex.compile("(" + "|".join(map(regex.escape, sorted(self.added, key=len, reverse=True))) + ")") if self.added else None
        self._pieces = regex.compile(PATTERN).findall
        self._cache: dict[str, tuple[int, ...]] = {}

    def merge(self, data: bytes) -> list[int]:
        """Ids of one piece."""
        sym = [self.byte_id[b] for b in data]
        n = len(sym)
        right, left = [*range(1, n), -1], [*range(-1, n - 1)]
        merges = self.merges
        heap = [(m[0], i, sym[i], sym[i + 1], m[1]) for i in range(n - 1) if (m := merges.get((sym[i], sym[i + 1])))]
        heapq.heapify(heap)
        while heap:
            _, i, a, b, new = heapq.heappop(heap)
            j = right[i]
            if sym[i] != a or j < 0 or sym[j] != b:  # stale
                continue
            sym[i], sym[j] = new, -1
            k = right[i] = right[j]
            if k >= 0:
                left[k] = i
                if m := merges.get((new, sym[k])):
                    heapq.heappush(heap, (m[0], i, new, sym[k], m[1]))
            h = left[i]
            if h >= 0 and (m := merges.get((sym[h], new))):
                heapq.heappush(heap, (m[0], h, sym[h], new, m[1]))
        return [s for s in sym if s >= 0]

    def encode(self, text: str) -> array:
        ids, cache = array("i"), self._cache
        for at, part in enumerate(self._cut.split(text) if self._cut else [text]):
            if at % 2:
                ids.append(self.added[part])
                continue
            for piece in self._pieces(part):
                found = cache.get(piece)
                if found is None:
                    found = tuple(self.merge(piece.encode("utf-8", "replace")))
                    if len(piece) <= CACHE_CHARS:
                        if len(cache) >= CACHE:
                            cache.clear()
                        cache[piece] = found
                ids.extend(found)
        return ids

    def decode(self, ids) -> str:
        return b"".join(map(self.bytes_of.__getitem__, ids)).decode("utf-8", "replace")


_LOADED: dict[str, Bpe] = {}


def load(model: bytes) -> Bpe:
    """One instance per process and model."""
    key = hashlib.sha256(model).hexdigest()
    if key not in _LOADED:
        _LOADED.clear()
        _LOADED[key] = Bpe(model)
    return _LOADED[key]


def _model(spark, path: str):
    with open(path, "rb") as f:
        return spark.sparkContext.broadcast(f.read())


def encode(docs: DataFrame, path: str, doc_id: str = "doc_id", text: str = "text", decoded: bool = False, rows: int = 512) -> DataFrame:
    """(doc_id, ids array<int>), and with decoded the text that the ids give. ``rows``: texts handled at once."""
    model = _model(docs.sparkSession, path)

    def run(batches):
        bpe = load(model.value)
        for whole in batches:
            for at in range(0, whole.num_rows, rows):
                batch = whole.slice(at, rows)
                ids, ends, texts = array("i"), [0], []
                for t in batch.column(1):
                    own = bpe.encode(t.as_py())
                    ids.extend(own)
                    ends.append(len(ids))
                    if decoded:
                        texts.append(bpe.decode(own))
                cols = [batch.column(0), pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.Array.from_buffers(pa.int32(), len(ids), [None, pa.py_buffer(ids)]))]
                yield pa.RecordBatch.from_arrays(cols + [pa.array(texts, pa.string())] * decoded, [doc_id, "ids", "decoded"][: 2 + decoded])

    kind = docs.schema[doc_id].dataType.simpleString()
    return docs.select(doc_id, text_of(text).alias("t")).mapInArrow(run, f"`{doc_id}` {kind}, ids array<int>" + ", decoded string" * decoded)


def decode(encoded: DataFrame, path: str, doc_id: str = "doc_id", ids: str = "ids") -> DataFrame:
    """(doc_id, decoded string); null ids are none."""
    model = _model(encoded.sparkSession, path)

    def run(batches):
        bpe = load(model.value)
        for batch in batches:
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([bpe.decode(x) for x in batch.column(1).to_pylist()], pa.string())], [doc_id, "decoded"])

    kind = encoded.schema[doc_id].dataType.simpleString()
    return encoded.select(doc_id, F.coalesce(ids, F.array().cast("array<int>")).alias("x")).mapInArrow(run, f"`{doc_id}` {kind}, decoded string")
