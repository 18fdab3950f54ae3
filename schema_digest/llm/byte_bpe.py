"""Byte-level BPE encoding and decoding by batched numpy merge rounds.

The symbols of many words lie in one flat array. In each round the rank of every neighbouring pair is found by binary
search over the sorted pair keys, the lowest rank of each word is taken, and all its pairs of that rank are merged,
leftmost first. Since a pair can only come to be after the merges that make its parts, whose ranks are lower, this
gives the same tokens as merging one pair at a time. Words seen before are looked up; the store of them is emptied
when it has grown to STORE words, which changes no result.

Plan: one pass, no shuffle; the merge table (a fixed vocabulary file) goes out with the task.

Defined cases: a null text is empty and has no tokens; text is never cut; special tokens in a text become their own
ids, as the tokenizers library does by default.
"""

from __future__ import annotations

import json
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .frames import batch, carried, with_row
from .kernels import give_back, slices

#: The pre-tokenisation pattern of byte-level BPE; a fixed value.
PATTERN = r"""'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"""
STORE = 400_000
#: Words of more characters are merged again each time, so that what is stored has a bound in bytes.
LONGEST = 64


def byte_letters() -> dict[str, int]:
    """The printable letter that stands for each byte in vocabulary files: itself where printable, else from 256 on."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    out = {chr(b): b for b in plain}
    out |= {chr(256 + i): b for i, b in enumerate(b for b in range(256) if b not in set(plain))}
    return out


class Coder:
    """Encodes and decodes with a tokenizers JSON file of a byte-level BPE."""

    def __init__(self, path: str):
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        vocabulary: dict[str, int] = spec["model"]["vocab"]
        letters = byte_letters()
        pairs = [tuple(m.split(" ")) if isinstance(m, str) else tuple(m) for m in spec["model"]["merges"]]
        keys = np.array([vocabulary[a] << 32 | vocabulary[b] for a, b in pairs], np.int64)
        order = np.argsort(keys)
        self.keys, self.rank = keys[order], order.astype(np.int64)
        self.into = np.array([vocabulary[a + b] for a, b in pairs], np.int64)[order]
        self.of_byte = np.zeros(256, np.int64)
        for letter, byte in letters.items():
            self.of_byte[byte] = vocabulary[letter]
        pieces = {i: bytes(letters[c] for c in t) for t, i in vocabulary.items()}
        self.special = {a["content"]: a["id"] for a in spec.get("added_tokens", [])}
        pieces |= {i: t.encode() for t, i in self.special.items()}
        top = max(pieces) + 1
        self.length = np.array([len(pieces.get(i, b"")) for i in range(top)], np.int64)
        self.start = np.cumsum(self.length) - self.length
        self.flat = np.frombuffer(b"".join(pieces.get(i, b"") for i in range(top)), np.uint8)
        self.seen: dict[str, bytes] = {}

    def merge(self, words: list[bytes]) -> list[bytes]:
        """The ids of each word as little-endian unsigned 32-bit integers."""
        size = np.array([len(w) for w in words], np.int64)
        symbol = self.of_byte[np.frombuffer(b"".join(words), np.uint8)]
        word = np.repeat(np.arange(len(words)), size)
        done_symbol, done_word = [], []
        while len(symbol):
            key = symbol[:-1] << 32 | symbol[1:]
            at = np.minimum(np.searchsorted(self.keys, key), len(self.keys) - 1)
            rank = np.where((self.keys[at] == key) & (word[1:] == word[:-1]), self.rank[at], 1 << 40)
            lead = np.flatnonzero(np.concatenate([[True], word[1:] != word[:-1]]))
            least = np.minimum.reduceat(np.append(rank, 1 << 40), lead)
            count = np.diff(np.append(lead, len(symbol)))
            each = np.repeat(least, count)
            over = each >= 1 << 40
            if over.any():
                done_symbol.append(symbol[over])
                done_word.append(word[over])
                keep = ~over
                pick = np.append((rank == each[:-1]), False)[keep]
                into = np.append(self.into[at], 0)[keep]
                symbol, word = symbol[keep], word[keep]
            else:
                pick, into = np.append(rank == each[:-1], False), np.append(self.into[at], 0)
            if not len(symbol):
                break
            # of picked pairs that overlap, as in aaa, every second one
            index = np.arange(len(pick))
            before = np.maximum.accumulate(np.where(pick, -1, index))
            pick &= (index - before) % 2 == 1
            symbol = np.where(pick, into, symbol)
            stay = np.ones(len(symbol), bool)
            stay[1:] = ~pick[:-1]
            symbol, word = symbol[stay], word[stay]
        if not done_symbol:
            return [b""] * len(words)
        symbol, word = np.concatenate(done_symbol), np.concatenate(done_word)
        order = np.argsort(word, kind="stable")
        raw = symbol[order].astype("<u4").tobytes()
        ends = np.cumsum(np.bincount(word, minlength=len(words))) * 4
        return [raw[a:b] for a, b in zip(np.concatenate([[0], ends[:-1]]).tolist(), ends.tolist(), strict=True)]

    def encode(self, texts: list[str]) -> list[bytes]:
        import regex

        cut = regex.compile(PATTERN)
        parts: list[list[str]] = []
        for text in texts:
            if any(s in text for s in self.special):
                own: list[str] = []
                for piece in regex.split("(" + "|".join(map(regex.escape, self.special)) + ")", text):
                    own += [piece] if piece in self.special else cut.findall(piece)
                parts.append(own)
            else:
                parts.append(cut.findall(text))
        if len(self.seen) > STORE or not self.seen:
            self.seen = {t: int(i).to_bytes(4, "little") for t, i in self.special.items()}
        fresh = list(set().union(*parts) - self.seen.keys())
        long = set()
        for k in range(0, len(fresh), 50_000):
            some = fresh[k : k + 50_000]
            self.seen.update(zip(some, self.merge([w.encode() for w in some]), strict=True))
            long.update(w for w in some if len(w) > LONGEST)
        get = self.seen.__getitem__
        out = [b"".join(map(get, p)) for p in parts]
        for w in long:
            del self.seen[w]
        return out

    def decode(self, rows: list[bytes]) -> list[str]:
        ids = np.frombuffer(b"".join(rows), "<u4").astype(np.int64)
        size = self.length[ids]
        ends = np.cumsum(size)
        take = np.repeat(self.start[ids] - (ends - size), size) + np.arange(ends[-1] if len(ends) else 0)
        raw = self.flat[take].tobytes()
        bounds = np.concatenate([[0], ends])[np.cumsum([0, *[len(r) // 4 for r in rows]])].tolist()
        return [raw[a:b].decode("utf-8", "replace") for a, b in zip(bounds[:-1], bounds[1:], strict=True)]


def round_trip(docs: DataFrame, path: str, keep: list[str] | None = None) -> DataFrame:
    """Each document's row, its token ids (binary, little-endian unsigned 32-bit) and the text decoded from them."""
    coder = Coder(path)
    frame = carried(docs, keep)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        schema = pa.schema([("row", pa.null()), ("ids", pa.binary()), ("decoded", pa.string())])
        for b in slices(batches, most=2 << 20):
            ids = coder.encode(b.column(1).to_pylist())
            yield batch(schema, b.column(0), ids, coder.decode(ids))

    out = frame.mapInArrow(run, with_row(frame, "ids binary", "decoded string"))
    give_back()  # what the model and its pickled form took in the driver
    return out


def vocabulary_path() -> str:
    from schema_digest import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


def query(spark, sf_dir: str) -> DataFrame:
    out = round_trip(spark.read.parquet(f"{sf_dir}/documents.parquet"), vocabulary_path(), ["doc_id"])
    return out.select("row.doc_id", (F.octet_length("ids") / 4).cast("long").alias("n_tokens"), F.sha2("ids", 256).alias("ids_sha256"), F.sha2(F.col("decoded").cast("binary"), 256).alias("decoded_sha256"))


def encode_documents(spark, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The documents with their token ids, as the trainer reads them."""
    out = round_trip(docs, vocabulary_path())
    n = (F.octet_length("ids") / 4).cast("long")
    return out.select("row.doc_id", n.alias("n_tokens"), "ids", F.sha2("ids", 256).alias("ids_sha256"), F.sha2(F.col("decoded").cast("binary"), 256).alias("decoded_sha256"))
