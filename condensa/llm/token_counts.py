"""Token counts of whole texts without a shuffle of pre-tokens.

Tier one, broadcast: a compact table (minimal perfect hash, 8-byte check and 1-byte length a slot) of the
pre-tokens that training made most frequent, that is the vocabulary itself, with the lengths that the library gives
them. Tier two, in each worker: bounded caches over the library's own model for everything else. Strings of special
tokens inside texts count as the library's default treats them.

Tokenizers of other kinds (normalizers, other pre-tokenizers, sentencepiece models) are run by their library on whole texts.

Defined results: a null text counts as an empty one (0 bytes, 0 tokens); repeated rows each give a row.
"""

from __future__ import annotations

import json
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import regex
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .bpe import CHUNKS, PIECES, Chunks, pieces
from .common import table
from .perfect_hash import PerfectHash

#: The pattern of the library's byte-level pre-tokenizer.
BYTE_LEVEL = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"
ODD = -(1 << 60)


def byte_symbols() -> dict[int, str]:
    """Printable stand-ins of the 256 bytes in byte-level vocabularies: bytes that print stand for themselves,
    the others follow from code point 256 on."""
    prints = [*range(33, 127), *range(161, 173), *range(174, 256)]
    others = [b for b in range(256) if b not in prints]
    return {b: chr(b) for b in prints} | {b: chr(256 + k) for k, b in enumerate(others)}


class TokenCounter:
    """Counts of one tokenizer file. Pickled as the file's content and the compact table."""

    def __init__(self, path: str):
        with open(path, "rb") as f:
            self.model_bytes = f.read()
        self.kind = "json" if path.endswith(".json") else "model"
        self.table = None
        if self.kind == "json":
            spec = json.loads(self.model_bytes)
            pre = spec.get("pre_tokenizer") or {}
            plain = not spec.get("normalizer") and pre.get("type") == "ByteLevel" and pre.get("use_regex") and not pre.get("add_prefix_space") and spec["model"]["type"] == "BPE"
            if plain and not any(t["single_word"] or t["lstrip"] or t["rstrip"] for t in spec["added_tokens"]):
                self._load()
                words = [w for w in spec["model"]["vocab"] if w not in self.specials]
                back = {s: b for b, s in byte_symbols().items()}
                keys = [bytes(back[c] for c in w) for w in words if all(c in back for c in w)]
                index = PerfectHash(keys)
                checks, lengths = np.zeros(len(keys), np.uint64), np.zeros(len(keys), np.uint16)
                for key, h in zip(keys, index.hashes):
                    s = index.slot_of_hash(h)
                    checks[s], lengths[s] = h, len(self.lib.model.tokenize(key.decode("latin-1").translate(self.symbols)))
                index.hashes = None
                self.table = (index, checks, lengths)
        self._prepare()

    def __getstate__(self):
        return {k: self.__dict__[k] for k in ("model_bytes", "kind", "table")}

    def __setstate__(self, state):
        self.__dict__.update(state)
        self._prepare()

    def _load(self) -> None:
        if self.kind == "model":
            import sentencepiece

            self.lib = sentencepiece.SentencePieceProcessor(model_proto=self.model_bytes)
            return
        from tokenizers import Tokenizer

        self.lib = Tokenizer.from_str(self.model_bytes.decode())
        self.lib.no_truncation()
        self.lib.no_padding()
        self.symbols = str.maketrans({chr(b): s for b, s in byte_symbols().items()})
        self.specials = sorted((t["content"] for t in json.loads(self.model_bytes)["added_tokens"]), key=len, reverse=True)

    def _prepare(self) -> None:
        self._load()
        if self.table:
            index, checks, lengths = self.table
            self.frequent = (index, checks.tolist(), lengths.tolist())
            self.matches = regex.compile(BYTE_LEVEL).findall
            self.cut = regex.compile("|".join(map(regex.escape, self.specials))) if self.specials else None
            self.pieces = Chunks(self._piece, PIECES)
            self.spaced = Chunks(self._spaced, CHUNKS)

    def _piece(self, piece: str) -> int:
        raw = piece.encode()
        index, checks, lengths = self.frequent
        h = xxhash.xxh64_intdigest(raw)
        slot = index.slot_of_hash(h)
        return lengths[slot] if checks[slot] == h else len(self.lib.model.tokenize(raw.decode("latin-1").translate(self.symbols)))

    def _text(self, text: str) -> int:
        return sum(map(self.pieces.__getitem__, self.matches(text)))

    def _spaced(self, part: str) -> int:
        """Tokens of a space and the part; hugely negative where the pattern may join that space to something else."""
        return ODD if not part or part[0].isspace() or part[-1].isspace() else self._text(" " + part)

    def _plain(self, text: str) -> int:
        first, *parts = text.split(" ")
        if not parts or not first or first[-1].isspace():
            return self._text(text)
        n = self._text(first) + sum(map(self.spaced.__getitem__, parts))
        return n if n >= 0 else self._text(text)

    def count(self, text: str) -> int:
        if not text:
            return 0
        if self.table is None:
            return len(self.lib.encode(text) if self.kind == "model" else self.lib.encode(text, add_special_tokens=False).ids)
        if self.cut is None or not any(s in text for s in self.specials):
            return self._plain(text)
        parts = self.cut.split(text)
        return len(parts) - 1 + sum(map(self._plain, parts))


def count_tokens(docs: DataFrame, counter, *, key: str = "doc_id", text: str = "text") -> DataFrame:
    """``key``, ``n_bytes`` and ``n_tokens`` of each row; ``counter`` broadcasts a TokenCounter (the size of the tokenizer's file)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        count = counter.value.count
        for b in batches:
            for rows in pieces(b):
                counts = pa.array([count(t) if t else 0 for t in rows.column(2).to_pylist()], pa.int64())
                yield pa.RecordBatch.from_arrays([rows.column(0), rows.column(1), counts], ["key", "n_bytes", "n_tokens"])

    kind = docs.schema[key].dataType.simpleString()
    whole = F.coalesce(F.col(text).cast("string"), F.lit(""))
    return docs.select(F.col(key).alias("key"), F.octet_length(whole).cast("long").alias("n_bytes"), whole.alias("text")).mapInArrow(run, f"key {kind}, n_bytes bigint, n_tokens bigint").withColumnRenamed("key", key)


def op5_token_counts(spark: SparkSession, sf_dir: str, limit: int = 512) -> DataFrame:
    from condensa import _tokenizer_assets

    counter = spark.sparkContext.broadcast(TokenCounter(_tokenizer_assets.path("byte_bpe_50k.json")))
    return count_tokens(table(spark, sf_dir, "documents"), counter).withColumn("over_limit", F.col("n_tokens") > limit)
