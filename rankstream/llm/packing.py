"""Packing by power-of-two decomposition.

Each document's token ids (with one end id appended) are cut into pieces whose
lengths are the powers of two in the binary form of its length, largest first,
with as many full-length pieces as fit. Every piece is a sequence of its own
and belongs to the bucket of its length, so no sequence crosses documents and
no token is padding. One narrow pass: no row is shuffled.

Nulls: a null text counts as empty and gives one piece of one id (the end id);
a null doc_id is carried through. Repeated rows are packed each. An empty
table gives an empty result. Columns other than doc_id and text are ignored.
"""

from __future__ import annotations

import json
import re
import struct
import zlib
from collections.abc import Iterable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

MAX_TOKENS = 4096
END_ID = 2
#: Memory bound of the per-worker cache of encoded words, in entries.
CACHE_WORDS = 600_000
# Fixed value: the word pattern of the vocabularies that are encoded word by word.
_SPLIT = r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"
#: Characters for which lower-casing, composition and word splitting act on each character alone.
_PLAIN = re.compile("[^\t\n\r -~¡-įı-ɏ‐-―‘-‟•…€]")
_WORKER: dict = {}


def tokenizer_path(name: str = "word_bpe_49k.json") -> str:
    from rankstream import _tokenizer_assets

    return _tokenizer_assets.path(name)


def _byte_letters() -> dict[int, int]:
    """Byte-level vocabularies write byte b as itself where it prints, else as the next free letter from 256 on."""
    shown = [*range(33, 127), *range(161, 173), *range(174, 256)]
    hidden = [b for b in range(256) if b not in shown]
    return {b: b for b in shown} | {b: 256 + i for i, b in enumerate(hidden)}


class WordEncoder:
    """Encodes texts to packed little-endian 32-bit ids, remembering the ids of words seen.

    The vocabulary's pre-tokeniser never joins across white space and treats
    letters, digits and other signs as separate runs, so a text's ids are the
    concatenation of those of its white-space-separated words. Runs of letters
    go to the merge model directly. Texts with characters outside the plain
    set, or with the marker of a special token, are encoded whole by the
    library, and so are all texts if the file is of another kind.
    """

    def __init__(self, path: str):
        import regex
        from tokenizers import Tokenizer

        self.model = Tokenizer.from_file(path)
        with open(path, encoding="utf-8") as f:
            told = json.load(f)
        steps = [x["type"] for x in (told.get("normalizer") or {}).get("normalizers", [])]
        split = (told.get("pre_tokenizer") or {}).get("pretokenizers", [{}])[0].get("pattern", {}).get("Regex")
        self.by_word = steps == ["NFC", "Replace", "Lowercase"] and split == _SPLIT and not told.get("post_processor")
        self.words: dict[str, bytes] = {}
        self.parts: dict[str, bytes] = {}
        self.letters = _byte_letters()
        self.merge = self.model.model.tokenize
        self.split = regex.compile(r"\p{L}+|[^\p{L}]+").findall

    def _pack(self, ids: list[int]) -> bytes:
        return struct.pack(f"<{len(ids)}I", *ids)

    def _learn(self, missing: Iterable[str]) -> None:
        merge, letters, parts, words = self.merge, self.letters, self.parts, self.words
        for word in missing:
            # An apostrophe may bind letters that follow it, so such words stay whole.
            pieces = [word] if word.isalpha() or "'" in word else self.split(word)
            got = []
            for p in pieces:
                packed = parts.get(p)
                if packed is None:
                    if p.isalpha():
                        packed = self._pack([t.id for t in merge(p.encode().decode("latin-1").translate(letters))])
                    else:
                        packed = self._pack(self.model.encode(p, add_special_tokens=False).ids)
                    parts[p] = packed
                got.append(packed)
            words[word] = b"".join(got)

    def encode_many(self, texts: list[str]) -> Iterator[bytes]:
        if len(self.words) > CACHE_WORDS:
            self.words.clear()
        if len(self.parts) > CACHE_WORDS:
            self.parts.clear()
        look = self.words.__getitem__
        for text in texts:
            if not self.by_word or "<|" in text or _PLAIN.search(text):
                yield self._pack(self.model.encode(text, add_special_tokens=False).ids)
                continue
            parts = text.lower().split()
            missing = set(parts).difference(self.words)
            if missing:
                self._learn(missing)
            yield b"".join(map(look, parts))


def pieces(length: int, most: int = MAX_TOKENS) -> list[int]:
    """The binary decomposition of ``length``, largest first, with full pieces of ``most`` (a power of two)."""
    out = [most] * (length // most)
    rest = length % most
    return out + [1 << b for b in range(rest.bit_length() - 1, -1, -1) if rest >> b & 1]


_SCHEMA = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, bucket int"


def _cutter(path: str, most: int, end_id: int, with_ids: bool):
    arrow = pa.schema([("doc_id", pa.int64()), ("start", pa.int64()), ("length", pa.int64()), ("ids_crc32", pa.int64()), ("doc_tokens", pa.int64()), ("bucket", pa.int32())] + [("ids", pa.binary())] * with_ids)

    def run(batches):
        coder = _WORKER.get(path)
        if coder is None:
            coder = _WORKER[path] = WordEncoder(path)
        tail = end_id.to_bytes(4, "little")
        for batch in batches:
            for at in range(0, batch.num_rows, 256):
                part = batch.slice(at, 256)
                rows: list[list] = [[] for _ in arrow]
                texts = [t or "" for t in part.column(1).to_pylist()]
                for doc, ids in zip(part.column(0).to_pylist(), coder.encode_many(texts), strict=True):
                    ids += tail
                    n, start = len(ids) // 4, 0
                    for size in pieces(n, most):
                        cut = ids[4 * start : 4 * (start + size)]
                        for to, value in zip(rows, (doc, start, size, zlib.crc32(cut), n, size.bit_length() - 1, cut), strict=False):
                            to.append(value)
                        start += size
                yield pa.RecordBatch.from_arrays([pa.array(r, f.type) for r, f in zip(rows, arrow, strict=True)], schema=arrow)

    return run


def pack(documents: DataFrame, tokenizer: str | None = None, most: int = MAX_TOKENS, end_id: int = END_ID, with_ids: bool = False) -> DataFrame:
    """One row per piece; ``bucket`` is log2 of its length; ``ids`` (optional) its little-endian 32-bit ids.

    ``sequence_id`` is unique: the partition's number and the piece's place in
    it. ``offset`` is 0 since each piece fills its sequence.
    """
    if most & (most - 1) or most < 1:
        raise ValueError("most must be a power of two")
    schema = _SCHEMA + (", ids binary" if with_ids else "")
    slim = documents.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    made = slim.mapInArrow(_cutter(tokenizer or tokenizer_path(), most, end_id, with_ids), schema)
    return made.withColumn("sequence_id", F.monotonically_increasing_id()).withColumn("offset", F.lit(0).cast("long"))


def write_buckets(packed: DataFrame, path: str) -> None:
    """Write pieces in one folder per bucket, so that a reader draws batches of equal lengths."""
    packed.write.partitionBy("bucket").parquet(path)


def padding_share(packed: DataFrame) -> DataFrame:
    """(tokens, padded_tokens, sequences) over all sequences."""
    return packed.groupBy("sequence_id").agg(F.sum("length").alias("n")).agg(
        F.sum("n").alias("tokens"), F.sum(F.pow(2, F.ceil(F.log2("n"))).cast("long") - F.col("n")).alias("padded_tokens"), F.count("*").alias("sequences")
    )
