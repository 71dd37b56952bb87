r"""Packing without padding: each document is split into pieces of power-of-two length, and equal lengths share a bucket.

A document is its token ids and the end id. It is cut into as many pieces of the longest length as fit, then into the
binary digits of the rest, longest first. A piece is a sequence of its own, so no sequence crosses documents, and a
batch drawn from one bucket needs no padding.

Defined results. A null text is empty: its document is the end id alone. Repeated rows are documents of their own.
Any length of text is taken whole. An empty table gives no rows. Other columns are ignored.

The tokenizer splits at blanks before it looks at anything else, so a text's ids are its words' ids in a row; each
worker keeps the ids of the words that it has seen, up to a bounded number.
"""

from __future__ import annotations

import os
import re
import zlib
from array import array
from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from partflow.llm.common import table
from partflow.storage import ship

LONGEST = 4096
END_ID = 2
#: Words of which a worker keeps the ids.
MOST_WORDS = 1_000_000
PIECES_SCHEMA = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long"


def vocabulary() -> str:
    from partflow import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


#: A word of Latin letters (all of them one normalised code point, in either case) and the signs after it.
_PLAIN = re.compile("([a-zA-Z\u00c0-\u00d6\u00d8-\u00f6\u00f8-\u012f\u0131-\u0148\u014a-\u017e]+)([.,!?;:*#%&$|()\\-]*)")
_BLANK_RUN = re.compile("[ \t\n\x0b\x0c\r]+")
#: Characters that Python's split takes for blanks and the tokenizer does not.
_ODD = re.compile("[\x1c-\x1f]")


def _byte_letters() -> dict[int, int]:
    """Byte-level BPE writes printable bytes as themselves and the others as the code points from 256 on."""
    plain = [b for b in range(256) if 33 <= b <= 126 or 161 <= b <= 172 or b >= 174]
    rest = [b for b in range(256) if b not in plain]
    return {b: 256 + i for i, b in enumerate(rest)}


class WordEncoder(dict):
    """Ids of words as little-endian unsigned 32-bit bytes, through a bounded memory.

    The tokenizer never joins what a blank separates. Of a plain word, it lowers the letters, and takes letters and
    signs for two units; the letters go straight to the merges. Any other word goes through the whole tokenizer.
    """

    def __init__(self, path: str, most_words: int = MOST_WORDS) -> None:
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        super().__init__()
        self.whole, self.most_words, self.units, self.letters = Tokenizer.from_file(path), most_words, {}, _byte_letters()
        self.merges = self.whole.model

    def __missing__(self, word: str) -> bytes:
        if plain := _PLAIN.fullmatch(word):
            ids = self._letters(plain[1].lower()) + (self._any(plain[2]) if plain[2] else b"")
        else:
            ids = self._any(word)
        self[word] = ids
        return ids

    def _letters(self, unit: str) -> bytes:
        if (ids := self.units.get(unit)) is None:
            shown = unit if unit.isascii() else unit.encode().decode("latin-1").translate(self.letters)
            ids = self.units[unit] = array("I", [t.id for t in self.merges.tokenize(shown)]).tobytes()
        return ids

    def _any(self, unit: str) -> bytes:
        if (ids := self.units.get(unit)) is None:
            ids = self.units[unit] = array("I", self.whole.encode(unit, add_special_tokens=False).ids).tobytes()
        return ids

    def encode(self, text: str) -> bytes:
        if len(self) > self.most_words:
            self.clear()
            self.units.clear()
        words = _BLANK_RUN.split(text) if _ODD.search(text) else text.split()
        return b"".join(map(self.__getitem__, words))


_CODERS: dict[str, WordEncoder] = {}


def coder(path: str) -> WordEncoder:
    """One encoder for each worker process, kept between its tasks."""
    if path not in _CODERS:
        _CODERS[path] = WordEncoder(path)
    return _CODERS[path]


def lengths(n: int, longest: int = LONGEST) -> list[int]:
    """``n`` as powers of two, the longest first."""
    out, rest = [longest] * (n // longest), n % longest
    return out + [1 << b for b in range(rest.bit_length() - 1, -1, -1) if rest >> b & 1]


def pieces(docs: DataFrame, path: str | None = None, longest: int = LONGEST, end_id: int = END_ID) -> DataFrame:
    """A row of PIECES_SCHEMA for each piece of each document."""
    if longest & (longest - 1):
        raise ValueError("the longest length is a power of two")
    path = path or vocabulary()
    ship(docs.sparkSession)
    end = end_id.to_bytes(4, "little")

    def cut(frames: Iterator) -> Iterator:
        import pandas as pd

        words = coder(path)
        names = [c.split()[0] for c in PIECES_SCHEMA.split(", ")]
        for frame in frames:
            rows = []
            for doc, text in zip(frame["doc_id"], frame["text"], strict=True):
                data = words.encode(text or "") + end
                total, start = len(data) // 4, 0
                doc = None if doc is None or doc != doc else int(doc)
                for n in lengths(total, longest):
                    rows.append((doc, start, n, zlib.crc32(data[4 * start : 4 * (start + n)]), total))
                    start += n
            yield pd.DataFrame(rows, columns=names).astype({"doc_id": "Int64"})

    return docs.select(F.col("doc_id").cast("string").alias("doc_id"), "text").mapInPandas(cut, PIECES_SCHEMA)


def pack(docs: DataFrame, **options) -> DataFrame:
    """Pieces with their sequence and bucket. A sequence holds one piece, at offset 0; the bucket is its length."""
    return pieces(docs, **options).withColumns({"sequence_id": F.monotonically_increasing_id(), "offset": F.lit(0).cast("long"), "bucket": F.col("length")})


def write_buckets(packed: DataFrame, path: str) -> None:
    """One folder for each length, for readers that draw batches of one length."""
    packed.write.partitionBy("bucket").parquet(path)


def op5_binary_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack(table(spark, sf_dir, "documents"))
