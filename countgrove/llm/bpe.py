"""Byte-pair encoding and decoding with forced boundaries.

A pair of neighbouring bytes that occurs inside no token of the vocabulary can never be merged over, so
it marks a certain cut. Every pre-token is divided there, the fragments are encoded independently of each
other and their ids concatenated. Fragments and words are short and repeat, so each worker remembers the
ids of those it has seen (a bounded memory that is emptied when full).

Defined results: null and empty texts give no ids and an empty decoded text; literal special tokens in a
text become their ids, as in the tokenizers library; other columns of the input are carried along only
where asked for; an empty table gives an empty table.
"""

from __future__ import annotations

import hashlib
import heapq
import json
import unicodedata
from array import array
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame, SparkSession

from .support import ship

REMEMBERED = 450_000
LONGEST_REMEMBERED = 48
SHORT = 40
_NEVER = 1 << 62


def byte_symbols() -> list[str]:
    """The printable stand-in character of each byte in byte-level vocabularies: itself, or from 256 on."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    out, extra = [""] * 256, 256
    for b in range(256):
        if b in plain:
            out[b] = chr(b)
        else:
            out[b], extra = chr(extra), extra + 1
    return out


class Memo(dict):
    """A dictionary that computes what is missing and is emptied when full."""

    def __init__(self, compute, most: int = REMEMBERED, longest: int = LONGEST_REMEMBERED):
        super().__init__()
        self.compute, self.most, self.longest = compute, most, longest

    def __missing__(self, key):
        value = self.compute(key)
        if len(key) <= self.longest:
            if len(self) >= self.most:
                self.clear()
            self[key] = value
        return value


class Codec:
    """Encoder and decoder of one tokenizer description (JSON of the tokenizers library, kind BPE)."""

    def __init__(self, description: str):
        spec = json.loads(description)
        model = spec["model"]
        self.suffix = model.get("end_of_word_suffix") or ""
        self.ids: dict[str, int] = model["vocab"]
        self.special = {t["content"]: t["id"] for t in spec.get("added_tokens", [])}
        size = max([*self.ids.values(), *self.special.values()]) + 1
        self.tokens = [""] * size
        for t, i in [*self.ids.items(), *self.special.items()]:
            self.tokens[i] = t
        self.symbols = byte_symbols()
        #: id of each byte inside a word, and of each byte that ends its word; -1 where the vocabulary has none
        self.units = [[self.ids.get(c + end, -1) for c in self.symbols] for end in ("", self.suffix)]
        self.merged: dict[tuple[int, int], int] = {}  # rank and made id in one number, ordered by rank
        for rank, (a, b) in enumerate(x if isinstance(x, list) else x.split(" ") for x in model["merges"]):
            self.merged[self.ids[a], self.ids[b]] = rank << 32 | self.ids[a + b]
        self.inner = self._pairs_inside()
        rule = spec["pre_tokenizer"]["pretokenizers"][0]["pattern"]["Regex"]
        self.words = regex.compile(rule).findall
        self.split_special = regex.compile("(" + "|".join(map(regex.escape, sorted(self.special, key=len, reverse=True))) + ")").split if self.special else None
        self.fragments = Memo(self._merge)
        self.known = Memo(self._encode_word)

    def _pairs_inside(self) -> bytes:
        """At 256 * a + b: 1 if some token of the vocabulary holds byte b right after byte a."""
        value = {c: i for i, c in enumerate(self.symbols)}
        inner = bytearray(65536)
        for token in self.ids:
            body = token[: -len(self.suffix)] if self.suffix and token.endswith(self.suffix) else token
            row = [value[c] for c in body if c in value]
            for a, b in zip(row, row[1:]):
                inner[a << 8 | b] = 1
        return bytes(inner)

    def cuts(self, raw: bytes) -> list[bytes]:
        """Fragments of a pre-token between its forced boundaries."""
        inner, first, out = self.inner, 0, []
        for i in range(1, len(raw)):
            if not inner[raw[i - 1] << 8 | raw[i]]:
                out.append(raw[first:i])
                first = i
        out.append(raw[first:])
        return out

    def _encode_word(self, word: str) -> bytes:
        parts = self.cuts(word.encode("utf-8"))
        if len(parts) == 1:
            return self._merge(parts[0] + b"\x01")
        known = self.fragments
        return b"".join([*(known[p + b"\x00"] for p in parts[:-1]), known[parts[-1] + b"\x01"]])

    def _merge(self, key: bytes) -> bytes:
        """Ids of a fragment; the last byte of the key says whether the fragment ends its word."""
        units = self.units[key[-1]]
        row = [i for i in [*map(self.units[0].__getitem__, key[:-2]), units[key[-2]]] if i >= 0]
        return array("I", self._few(row) if len(row) <= SHORT else self._many(row)).tobytes()

    def _few(self, row: list[int]) -> list[int]:
        """Merges of a short row, best pair first, by looking at all pairs left."""
        find = self.merged.get
        keys = [find(p, _NEVER) for p in zip(row, row[1:])]
        while keys:
            best = min(keys)
            if best == _NEVER:
                break
            i = keys.index(best)
            row[i : i + 2] = [best & 0xFFFFFFFF]
            del keys[i]
            if i:
                keys[i - 1] = find((row[i - 1], row[i]), _NEVER)
            if i < len(keys):
                keys[i] = find((row[i], row[i + 1]), _NEVER)
        return row

    def _many(self, units: list[int]) -> list[int]:
        """The same for a long row, by a queue."""
        n, find = len(units), self.merged.get
        right, left, alive = list(range(1, n + 1)), list(range(-1, n - 1)), [True] * n
        queue = [(m, i, units[i], units[i + 1]) for i in range(n - 1) if (m := find((units[i], units[i + 1]))) is not None]
        heapq.heapify(queue)
        while queue:
            m, i, a, b = heapq.heappop(queue)
            j = right[i] if alive[i] else n
            if j >= n or units[i] != a or units[j] != b:
                continue
            made = m & 0xFFFFFFFF
            units[i], alive[j], right[i] = made, False, right[j]
            if right[j] < n:
                left[right[j]] = i
                if (m := find((made, units[right[j]]))) is not None:
                    heapq.heappush(queue, (m, i, made, units[right[j]]))
            if left[i] >= 0 and (m := find((units[left[i]], made))) is not None:
                heapq.heappush(queue, (m, left[i], units[left[i]], made))
        return [u for u, x in zip(units, alive) if x]

    def _plain(self, text: str) -> bytes:
        text = unicodedata.normalize("NFC", text).replace("Σ", "σ").lower()
        return b"".join(map(self.known.__getitem__, self.words(text)))

    def encode(self, text: str) -> bytes:
        """Ids as little-endian unsigned 32-bit integers."""
        if self.split_special is None or "<|" not in text and not any(s in text for s in self.special):
            return self._plain(text)
        return b"".join(array("I", [self.special[p]]).tobytes() if p in self.special else self._plain(p) for p in self.split_special(text))

    def decode(self, ids: bytes) -> str:
        """Tokens joined as the library joins them where the description has no decoder: by one space."""
        return " ".join(map(self.tokens.__getitem__, array("I", ids)))


_codecs: dict[int, Codec] = {}

#: Columns that encode_decode can return, with their Arrow types.
COLUMNS = {"n_tokens": pa.int64(), "ids": pa.list_(pa.int32()), "ids_sha256": pa.string(), "decoded": pa.string(), "decoded_sha256": pa.string()}
_SQL = {"n_tokens": "bigint", "ids": "array<int>", "ids_sha256": "string", "decoded": "string", "decoded_sha256": "string"}


def _id_lists(rows: list[bytes]) -> pa.Array:
    ends = np.cumsum([0, *(len(r) // 4 for r in rows)]).astype(np.int32)
    return pa.ListArray.from_arrays(pa.array(ends), pa.array(np.frombuffer(b"".join(rows), "<i4")))


def _run(batches: Iterable[pa.RecordBatch], description, columns: tuple[str, ...]) -> Iterator[pa.RecordBatch]:
    key = description.id if hasattr(description, "id") else id(description)
    if key not in _codecs:
        _codecs.clear()
        _codecs[key] = Codec(description.value)
    codec = _codecs[key]
    for batch in batches:
        for at in range(0, batch.num_rows, 256):
            part = batch.slice(at, 256)
            out: dict[str, list] = {c: [] for c in columns}
            for text in part.column("text"):
                ids = codec.encode(text.as_py() or "")
                decoded = codec.decode(ids) if "decoded" in out or "decoded_sha256" in out else ""
                for c, rows in out.items():
                    rows.append(
                        len(ids) // 4 if c == "n_tokens" else ids if c == "ids" else hashlib.sha256(ids).hexdigest() if c == "ids_sha256" else decoded if c == "decoded" else hashlib.sha256(decoded.encode()).hexdigest()
                    )
            arrays = [part.column(0), *(_id_lists(rows) if c == "ids" else pa.array(rows, COLUMNS[c]) for c, rows in out.items())]
            yield pa.RecordBatch.from_arrays(arrays, ["key", *columns])


def encode_decode(df: DataFrame, tokenizer: str, id_col: str = "doc_id", text_col: str = "text", columns: tuple[str, ...] = ("n_tokens", "ids", "decoded")) -> DataFrame:
    """Encode each text and decode the ids again; one row per input row: the id column and `columns`.

    tokenizer: path of the description, read on the driver and broadcast (a fixed file of a few MB).
    """
    spark: SparkSession = df.sparkSession
    ship(spark)
    with open(tokenizer, encoding="utf-8") as f:
        description = spark.sparkContext.broadcast(f.read())
    plain = df.select(df[id_col].alias("key"), df[text_col].cast("string").alias("text"))
    kind = plain.schema["key"].dataType.simpleString()
    out = plain.mapInArrow(lambda batches: _run(batches, description, columns), f"key {kind}, " + ", ".join(f"{c} {_SQL[c]}" for c in columns))
    return out.withColumnRenamed("key", id_col)
