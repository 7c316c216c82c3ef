"""Vector best-fit packing of token sequences.

Documents become token ids and an end mark; only those longer than a sequence are cut. Every open bin has three
residual capacities: tokens, documents and attention cost (sum of squared lengths). A piece goes, longest first, into the
feasible bin that is best by the weighted norm of what would remain, or by the weighted dot product of the piece with the
bin's residual; without a feasible bin it opens one. Pieces are dealt by hash into groups of about GROUP, each packed on its own: all
groups have the same mix of lengths, so what splitting costs is a part of a bin per group.

A null text counts as empty and gives the end mark alone; repeated rows are packed each; an empty table gives no rows. Texts
of any length are cut, not dropped. Of equally good bins the one opened first takes a piece, and equal lengths go by key and
piece, so reruns agree. Only key and text are read, so other columns may have any name.
"""

from __future__ import annotations

import json
import re
import sys
import zlib
from array import array
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from logbench.llm.common import kept, map_rows, materialize, ship, text_or_empty

SEQUENCE = 2048
GROUP = 4096
END_ID = 0
TOKENIZER = "word_bpe_49k.json"
#: Chunks and words kept with their ids by one worker process, twice at most, and the longest that are kept.
CACHE_CHUNKS, CACHE_WORDS, CACHE_CHARS = 300_000, 500_000, 48
#: Signs that end a word: after a letter or digit they are tokens of their own.
SIGNS = b".,!?;:)\"*#$%&"

#: Texts that tell whether a tokenizer drops white space, lower-cases and parts words from signs.
PROBES = ("Two words", " lead, and  trail. ", "tab\tnew\nline", "Mixed CASE (signs)!?", "don't \"stop\" 3.14%", "a  b", "naïve Ünï 漢字 x")


#: Lower-case words of ASCII and Latin-1 letters in UTF-8: normal form, one piece for PLAIN_STEPS, and no special token.
LETTERS = re.compile(rb"(?:[a-z]|\xc3[\x9f-\xb6\xb8-\xbf])+")
#: Normalizers and pre-tokenizers that hand such a word to the model as it is, in the signs of BYTE_SIGNS.
PLAIN_STEPS = (
    {"type": "Sequence", "normalizers": [{"type": "NFC"}, {"type": "Replace", "pattern": {"Regex": r"\s+"}, "content": " "}, {"type": "Lowercase"}]},
    {"type": "Sequence", "pretokenizers": [
        {"type": "Split", "pattern": {"Regex": r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"}, "behavior": "Removed", "invert": True},
        {"type": "ByteLevel", "add_prefix_space": False, "trim_offsets": True, "use_regex": False},
    ]},
)
#: Bytes to the signs that byte-level models have for them: printable ones stand for themselves.
_SHOWN = [*range(33, 127), *range(161, 173), *range(174, 256)]
BYTE_SIGNS = {b: 256 + k for k, b in enumerate(b for b in range(256) if b not in _SHOWN)}


class _Ids(dict):
    """White-space-free chunk (UTF-8) to its ids as little-endian unsigned 32-bit numbers.

    This tokenizer drops white space and no token spans it, so a text's ids are its chunks' ids in a row. It lower-cases
    and parts letters from signs, so a chunk's ids follow from those of its lower-case word and of the signs behind it;
    chunks that may hold a special token are left as they are.
    """

    def __init__(self, file: str):
        from tokenizers import Tokenizer

        super().__init__()
        self.tokenizer, self.words = Tokenizer.from_file(file), {}
        # Words of letters go to the model itself where no other step of the tokenizer would change them.
        steps = tuple(json.loads(x.__getstate__()) if x is not None else None for x in (self.tokenizer.normalizer, self.tokenizer.pre_tokenizer))
        plain = steps == PLAIN_STEPS and all("<|" in t.content for t in self.tokenizer.get_added_tokens_decoder().values()) and self.tokenizer.truncation is None and self.tokenizer.padding is None
        self.model = self.tokenizer.model if plain else None
        # What was known when a cache was last full: what is met again comes back from there, the rest is forgotten.
        self.old_chunks: dict[bytes, bytes] = {}
        self.old_words: dict[bytes, bytes] = {}

    def sound(self) -> bool:
        """Whether texts of PROBES come out as the tokenizer itself gives them; another tokenizer's may not."""
        return all(b"".join(map(self.__getitem__, t.encode().split())) == self.encode(t.encode()) for t in PROBES)

    def __missing__(self, chunk: bytes) -> bytes:
        ids = self.old_chunks.get(chunk)
        if ids is None:
            ids = self.made(chunk)
        if len(chunk) <= CACHE_CHARS:
            if len(self) >= CACHE_CHUNKS:
                self.old_chunks = dict(self)
                self.clear()
            self[chunk] = ids
        return ids

    def made(self, chunk: bytes) -> bytes:
        if b"<|" in chunk:
            return self.encode(chunk)
        lower = chunk.lower()
        stem = lower.rstrip(SIGNS)
        return self.word(stem) + self.word(lower[len(stem) :]) if len(stem) < len(lower) and stem[-1:].isalnum() else self.word(lower)

    def word(self, word: bytes) -> bytes:
        ids = self.words.get(word)
        if ids is None:
            ids = self.old_words.get(word)
            if ids is None:
                ids = self.encode(word)
            if len(word) <= CACHE_CHARS:
                if len(self.words) >= CACHE_WORDS:
                    self.old_words, self.words = self.words, {}
                self.words[word] = ids
        return ids

    def encode(self, chunk: bytes) -> bytes:
        if self.model is not None and chunk.isalpha() and chunk.islower():
            # bytes.isalpha() and islower() know ASCII only.
            ids = array("I", [t.id for t in self.model.tokenize(chunk.decode())])
        elif self.model is not None and LETTERS.fullmatch(chunk):
            ids = array("I", [t.id for t in self.model.tokenize(chunk.decode("latin-1").translate(BYTE_SIGNS))])
        else:
            ids = array("I", self.tokenizer.encode(chunk.decode(), add_special_tokens=False).ids)
        if sys.byteorder == "big":
            ids.byteswap()
        return ids.tobytes()


def tokenizer_file(name: str = TOKENIZER) -> str:
    from logbench import _tokenizer_assets

    return _tokenizer_assets.path(name)


def pieces(docs: DataFrame, text: str = "text", key: str = "doc_id", sequence: int = SEQUENCE, tokenizer: str | None = None) -> DataFrame:
    """key, piece, start, length, ids_crc32 of every piece. tokenizer: a file, by default found on each executor."""

    def make():
        file = tokenizer or tokenizer_file()
        known = kept(f"ids of {file}", lambda: _Ids(file))
        # Whole texts go to a tokenizer whose ids don't follow from the words'.
        whole = not known.sound()
        end, step = END_ID.to_bytes(4, "little"), 4 * sequence

        def work(rows) -> Iterator[tuple]:
            for key_value, words in rows:
                ids = (known.encode(words.encode()) if whole else b"".join(map(known.__getitem__, words.encode().split()))) + end
                for k in range(0, len(ids), step):
                    part = ids[k : k + step]
                    yield key_value, k // step, k // 4, len(part) // 4, zlib.crc32(part)

        return work

    return map_rows(docs.select(F.col(key).cast("long"), text_or_empty(text)), make, f"{key} long, piece int, start long, length long, ids_crc32 long")


def best_fit(lengths: np.ndarray, sequence: int = SEQUENCE, max_docs: int | None = None, max_attention: float | None = None, score: str = "norm", weights: tuple[float, float, float] = (1.0, 0.25, 0.25)) -> tuple[np.ndarray, np.ndarray]:
    """Bin and offset of each length. lengths should descend; each must fit an empty bin. A piece that breaks the
    attention capacity alone gets a bin of its own."""
    max_docs = max_docs or sequence
    max_attention = float(max_attention or sequence * sequence)
    n = len(lengths)
    used = np.zeros(max(n, 1), np.int64)
    bins, offsets, made = np.zeros(n, np.int64), np.zeros(n, np.int64), 0
    # Residual capacities of the open bins, side by side, and which bins they are.
    left, names, opened = np.zeros((3, max(n, 1))), np.zeros(max(n, 1), np.int64), 0
    w = np.array(weights)[:, None]
    smallest = np.minimum.accumulate(lengths[::-1])[::-1] if n else lengths
    for k in range(n):
        size = float(lengths[k])
        need = np.array([[size / sequence], [1 / max_docs], [size * size / max_attention]])
        place = -1
        if size < sequence and opened:
            rest = left[:, :opened] - need
            short = rest.min(0) < -1e-12
            value = (w * rest * rest).sum(0) if score == "norm" else -(w * need * left[:, :opened]).sum(0)
            value[short] = np.inf
            best = int(value.argmin())
            place = best if value[best] < np.inf else -1
        if place < 0:
            at, made = made, made + 1
            if size < sequence:
                place, opened = opened, opened + 1
                left[:, place], names[place] = 1.0, at
        else:
            at = int(names[place])
        if place >= 0:
            left[:, place] -= need[:, 0]
        bins[k], offsets[k] = at, used[at]
        used[at] += int(lengths[k])
        if k % 64 == 63:
            # Bins too full for every piece still to come are closed.
            least = float(smallest[k + 1]) / sequence if k + 1 < n else 2.0
            stay = np.flatnonzero((left[0, :opened] >= least - 1e-12) & (left[1, :opened] >= 1 / max_docs - 1e-12))
            left[:, : len(stay)], names[: len(stay)], opened = left[:, stay], names[stay], len(stay)
    return bins, offsets


def pack(cut: DataFrame, key: str = "doc_id", sequence: int = SEQUENCE, group: int = GROUP, max_docs: int | None = None, max_attention: float | None = None, score: str = "norm", weights: tuple[float, float, float] = (1.0, 0.25, 0.25)) -> DataFrame:
    """Add sequence_id and offset to pieces (key, piece, start, length, ids_crc32)."""
    ship(cut.sparkSession)
    cut = materialize(cut)
    groups = max(1, -(-cut.count() // group))
    names = cut.columns
    dealt = cut.withColumn("group", F.pmod(F.xxhash64(key, "piece", F.lit(11)), F.lit(groups)).cast("long"))

    def fill(rows: pd.DataFrame) -> pd.DataFrame:
        rows = rows.sort_values(["length", key, "piece"], ascending=[False, True, True], kind="stable", na_position="last", ignore_index=True)
        bins, offsets = best_fit(rows["length"].to_numpy(), sequence, max_docs, max_attention, score, weights)
        return rows[names].assign(sequence_id=rows["group"] * (1 << 32) + bins, offset=offsets)

    ddl = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in cut.schema.fields)
    return dealt.groupBy("group").applyInPandas(fill, f"{ddl}, sequence_id long, offset long")
