"""Token counts with a whole-token shortcut, and word-level token ids for packing.

The shortcut rests on a proof by exhaustion that needs no corpus: every vocabulary
string that is one pre-token is encoded once, and those that come back as exactly
their own id are known to be one token wherever they occur as a pre-token, since
merges never cross pre-tokens. Only the other pre-tokens are merged.
"""

from __future__ import annotations

import array
import functools
import re
import sys
import zlib

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tributary.llm.common import ODD, over_batches, texts

#: The pre-token patterns of the two vocabulary files.
BYTE_PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"
WORD_PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"
#: The same rules for texts without odd characters, where letters, digits and white space are these.
_L, _N, _S = "A-Za-zÀ-ÖØ-öø-ÿ", "0-9", r" \t\n\r"


def _near(pattern: str) -> re.Pattern:
    """A pattern spelt out over the agreed characters; the standard engine runs it faster."""
    spelt = pattern.replace(r"[^\s\p{L}\p{N}]", f"[^{_S}{_L}{_N}]").replace(r"[\p{L}]", f"[{_L}]").replace(r"[\p{N}]", f"[{_N}]")
    spelt = spelt.replace(r"\p{L}", f"[{_L}]").replace(r"\p{N}", f"[{_N}]").replace(r"\s", f"[{_S}]").replace(r"\S", f"[^{_S}]")
    return re.compile(spelt)


#: Bytes of a worker's memory of merged pre-tokens, as Python keeps them; when full it starts anew. Longer ones are not kept.
MEMORY, LONGEST = 32 << 20, 64


def vocabulary_path(name: str) -> str:
    """Where the public vocabulary file lies on this machine (every executor has the package)."""
    from tributary import _tokenizer_assets

    return _tokenizer_assets.path(name)


@functools.cache
def load(path: str):
    import os

    os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(path)
    t.no_truncation()
    t.no_padding()
    return t


def proven_whole(tokenizer, pattern: str = BYTE_PATTERN) -> frozenset[str]:
    """Vocabulary strings that are one pre-token and encode alone as their own single id."""
    rule = regex.compile(pattern)
    ids = sorted(tokenizer.get_vocab(with_added_tokens=False).values())
    strings = tokenizer.decode_batch([[i] for i in ids], skip_special_tokens=False)
    fit = [(i, s) for i, s in zip(ids, strings, strict=True) if s and "�" not in s and not ODD.search(s) and rule.fullmatch(s)]
    got = tokenizer.encode_batch([s for _, s in fit], add_special_tokens=False)
    return frozenset(s for (i, s), e in zip(fit, got, strict=True) if e.ids == [i])


def byte_alphabet() -> dict[str, int]:
    """The printable character that stands for each byte in byte-level vocabularies."""
    printable = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    hidden = [b for b in range(256) if b not in set(printable)]
    return {chr(b): b for b in printable} | {chr(256 + k): b for k, b in enumerate(hidden)}


@functools.cache
def merger(path: str):
    """The vocabulary's merges as ranks of byte strings, and the byte that stands for a word's end.

    Ids follow the order of the merges in both files, so an id is its own rank. The end of a
    word is byte 0xFF, which no UTF-8 text holds: its joins with single bytes come before all
    merges, which gives the vocabulary's own starting symbols.
    """
    import json

    import tiktoken

    with open(path, encoding="utf-8") as f:
        model = json.load(f)["model"]
    suffix, alphabet = model["end_of_word_suffix"] or "", byte_alphabet()

    def raw(token: str) -> bytes:
        end = bool(suffix) and token.endswith(suffix)
        return bytes(alphabet[c] for c in (token[: -len(suffix)] if end else token)) + b"\xff" * end

    ranks = {raw(t): i for t, i in model["vocab"].items()}
    return tiktoken.Encoding("ranks", pat_str=BYTE_PATTERN, mergeable_ranks=ranks, special_tokens={})._core_bpe, b"\xff" * bool(suffix)


class Memo(dict):
    """Values of merged pre-tokens, computed on first use and bounded in bytes."""

    def __init__(self, fn, most: int = MEMORY):
        super().__init__()
        self.fn, self.most, self.held = fn, most, 0

    def __missing__(self, key):
        out = self.fn(key)
        if len(key) <= LONGEST:
            # a key, its value and their place in the table
            self.held += sys.getsizeof(key) + sys.getsizeof(out) + 100
            if self.held > self.most:
                self.clear()
                self.held = 0
            self[key] = out
        return out


class Counter:
    """Counts tokens of whole texts exactly as the library does."""

    def __init__(self, path: str):
        self.tokenizer = load(path)
        self.whole = proven_whole(self.tokenizer)
        self.specials = [t.content for t in self.tokenizer.get_added_tokens_decoder().values()]
        self.rule = _near(BYTE_PATTERN)
        core, _ = merger(path)
        self.memo = Memo(lambda piece: len(core.encode_single_piece(piece.encode())))

    def plain(self, text: str) -> bool:
        return not ODD.search(text) and not any(s in text for s in self.specials)

    def count(self, text: str) -> int:
        if not self.plain(text):
            return len(self.tokenizer.encode(text, add_special_tokens=False).ids)
        parts = self.rule.findall(text)
        whole = self.whole
        rest = [p for p in parts if p not in whole]
        return len(parts) - len(rest) + sum(map(self.memo.__getitem__, rest))


@functools.cache
def counter(path: str) -> Counter:
    return Counter(path)


def count_tokens(docs: DataFrame, vocabulary: str = "byte_bpe_50k.json", limit: int = 1024, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``doc_id, n_bytes, n_tokens, over_limit`` of every whole text, one row for each input row.

    A null text counts as empty (0 bytes, 0 tokens); a null id stays null; repeated rows
    give repeated rows; an empty table gives an empty result; other columns are not read.
    """

    def run(b: pa.RecordBatch) -> pa.RecordBatch:
        own = counter(vocabulary_path(vocabulary))
        n = [own.count(t) for t in b.column(1).to_pylist()]
        return pa.RecordBatch.from_arrays([b.column(0), b.column(2), pa.array(n, pa.int64())], ["doc_id", "n_bytes", "n_tokens"])

    source = texts(docs, id_col, text_col).withColumn("n_bytes", F.octet_length("text").cast("bigint"))
    counted = over_batches(source, "doc_id bigint, n_bytes bigint, n_tokens bigint", run)
    return counted.withColumn("over_limit", F.col("n_tokens") > F.lit(limit))


class Encoder:
    """Ids of whole texts by the word-level vocabulary, as little-endian unsigned 32-bit values."""

    def __init__(self, path: str):
        self.tokenizer = load(path)
        self.specials = [t.content for t in self.tokenizer.get_added_tokens_decoder().values()]
        self.rule = _near(WORD_PATTERN)
        core, end = merger(path)
        self.memo = Memo(lambda piece: array.array("I", core.encode_single_piece(piece.encode() + end)).tobytes())

    def encode(self, text: str) -> bytes:
        if ODD.search(text) or any(s in text for s in self.specials):
            return np.asarray(self.tokenizer.encode(text, add_special_tokens=False).ids, "<u4").tobytes()
        parts = self.rule.findall(text.lower())
        return b"".join(map(self.memo.__getitem__, parts))


@functools.cache
def encoder(path: str) -> Encoder:
    return Encoder(path)


def cut_pieces(docs: DataFrame, capacity: int = 4096, vocabulary: str = "word_bpe_49k.json", end_id: int = 1, keep_ids: bool = False, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Documents as token pieces of at most ``capacity``: ``doc_id, piece, start, length, ids_crc32[, ids]``."""

    def run(b: pa.RecordBatch) -> pa.RecordBatch:
        own = encoder(vocabulary_path(vocabulary))
        tail = np.asarray([end_id], "<u4").tobytes()
        rows: list[tuple] = []
        for doc, text in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
            ids = own.encode(text) + tail
            for piece, at in enumerate(range(0, len(ids), 4 * capacity)):
                part = ids[at : at + 4 * capacity]
                rows.append((doc, piece, at // 4, len(part) // 4, zlib.crc32(part), part if keep_ids else None))
        doc, piece, start, length, crc, part = zip(*rows, strict=True)
        cols = [pa.array(doc, pa.int64()), pa.array(piece, pa.int32()), pa.array(start, pa.int64()), pa.array(length, pa.int64()), pa.array(crc, pa.int64())]
        names = ["doc_id", "piece", "start", "length", "ids_crc32"]
        if keep_ids:
            cols.append(pa.array([np.frombuffer(p, "<u4").astype("i4") for p in part], pa.list_(pa.int32())))
            names.append("ids")
        return pa.RecordBatch.from_arrays(cols, names)

    schema = "doc_id bigint, piece int, start bigint, length bigint, ids_crc32 bigint" + (", ids array<int>" if keep_ids else "")
    return over_batches(texts(docs, id_col, text_col), schema, run)
