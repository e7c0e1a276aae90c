"""Token counts for a byte-level BPE vocabulary by the whole-token shortcut.

The vocabulary is proved once on the driver: every vocabulary string is run through the merges,
and those that come out as one token enter the shortcut table.  On the executors a text is cut
into pre-tokens; a pre-token in the table counts one token, and only the others are merged.
"""

from __future__ import annotations

import json
import re
from collections.abc import Iterator
from functools import lru_cache

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gridweave.llm.common import map_batches

# The pre-token pattern of byte-level BPE, and the bytes that stand for themselves.
PRE_TOKEN = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"
PLAIN_BYTES = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]

#: Texts of these characters alone are cut by the local pattern; any other text by the library's own
#: pre-tokenizer, as the two may know different versions of the character tables.
SAFE_TEXT = re.compile(r"[\t\n\r\x20-\x7e\xa1-\xac\xae-ȳΑ-ΡΣ-ώА-я‐-‧€]*\Z")
LONG_TEXT = 1 << 20
#: Where the library's pre-tokens end whatever follows: before a space or line break after a Latin letter or digit.
SAFE_CUT = re.compile(r"(?<=[A-Za-z0-9])[ \n]")


def byte_symbols() -> list[str]:
    """The character by which the vocabulary writes each byte."""
    out, extra = [""] * 256, 256
    for b in PLAIN_BYTES:
        out[b] = chr(b)
    for b in range(256):
        if not out[b]:
            out[b], extra = chr(extra), extra + 1
    return out


class Merger:
    """The merge rules of a byte-level BPE file: tokens of a pre-token, in the vocabulary's own characters."""

    def __init__(self, spec: dict):
        model = spec["model"]
        self.vocab: dict[str, int] = model["vocab"]
        pairs = [tuple(m) if not isinstance(m, str) else tuple(m.split(" ")) for m in model["merges"]]
        self.rank = {pair: i for i, pair in enumerate(pairs)}

    def tokens(self, written: str) -> list[str]:
        """Merge the pair of lowest rank, leftmost first, until none is left."""
        parts = list(written)
        while len(parts) > 1:
            rank, i = min((self.rank.get(p, 1 << 60), i) for i, p in enumerate(zip(parts, parts[1:], strict=False)))
            if rank == 1 << 60:
                break
            pair, merged, i = (parts[i], parts[i + 1]), [], 0
            while i < len(parts):
                if i + 1 < len(parts) and (parts[i], parts[i + 1]) == pair:
                    merged.append(parts[i] + parts[i + 1])
                    i += 2
                else:
                    merged.append(parts[i])
                    i += 1
            parts = merged
        return parts

    def whole_tokens(self) -> list[str]:
        """The vocabulary strings that encode alone as one token, as text; strings that are no valid UTF-8 can't be pre-tokens."""
        byte_of = {c: b for b, c in enumerate(byte_symbols())}
        out = []
        for written in self.vocab:
            if all(c in byte_of for c in written) and len(self.tokens(written)) == 1:
                try:
                    out.append(bytes(byte_of[c] for c in written).decode())
                except UnicodeDecodeError:
                    continue
        return out


class _Counts(dict):
    """Token counts by pre-token: whole tokens count 1, others are merged when first met and remembered up to a bound."""

    def __init__(self, whole: list[str], model, most: int = 400_000):
        super().__init__(dict.fromkeys(whole, 1))
        self.whole, self.model, self.most, self.symbols = len(self), model, most, byte_symbols()

    def __missing__(self, piece: str) -> int:
        written = "".join(map(self.symbols.__getitem__, piece.encode()))
        n = len(self.model.tokenize(written))
        if len(piece) <= 64:
            if len(self) > self.most:
                for k in list(self)[self.whole :]:
                    del self[k]
            self[piece] = n
        return n


class TokenCounter:
    """Counts the tokens of whole texts as the tokenizers library does without special tokens added."""

    def __init__(self, path: str, whole: list[str]):
        import regex
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        kinds = spec["pre_tokenizer"] or {}
        if kinds.get("type") != "ByteLevel" or kinds.get("add_prefix_space") or not kinds.get("use_regex", True) or spec["normalizer"]:
            raise ValueError("the shortcut is for byte-level BPE without a normalizer or an added leading space")
        self.pattern = regex.compile(PRE_TOKEN)
        special = [t["content"] for t in spec["added_tokens"]]
        if any(t["lstrip"] or t["rstrip"] or t["single_word"] for t in spec["added_tokens"]):
            raise ValueError("added tokens that take white space or whole words are not handled")
        self.special = re.compile("|".join(map(re.escape, sorted(special, key=len, reverse=True)))) if special else None
        self.counts = _Counts(whole, self.tokenizer.model)

    def count(self, text: str) -> int:
        """Tokens of one text; a special token's string inside it is one token, as is the library's default."""
        if not text:
            return 0
        pieces = self.special.split(text) if self.special else [text]
        return len(pieces) - 1 + sum(map(self._plain, pieces))

    def _plain(self, text: str) -> int:
        one = self.counts.__getitem__
        if not SAFE_TEXT.match(text):
            return sum(sum(self._library(part)) for part in parts_of(text))
        if len(text) < LONG_TEXT:
            return sum(map(one, self.pattern.findall(text)))
        return sum(one(m[0]) for m in self.pattern.finditer(text))

    def _library(self, text: str) -> Iterator[int]:
        for _, (a, b) in self.tokenizer.pre_tokenizer.pre_tokenize_str(text):
            yield self.counts[text[a:b]]


def parts_of(text: str, size: int = LONG_TEXT) -> Iterator[str]:
    """A long text in parts of about ``size`` characters that have the same pre-tokens as the whole, where it can be cut."""
    at = 0
    while len(text) - at > size and (cut := SAFE_CUT.search(text, at + size)):
        yield text[at : cut.start()]
        at = cut.start()
    yield text[at:]


@lru_cache(maxsize=2)
def _counter(path: str, whole: tuple[str, ...]) -> TokenCounter:
    return TokenCounter(path, list(whole))


@lru_cache(maxsize=2)
def prove_whole_tokens(path: str) -> tuple[str, ...]:
    """The shortcut table of a vocabulary file; its size is bounded by the vocabulary."""
    with open(path, encoding="utf-8") as f:
        return tuple(Merger(json.load(f)).whole_tokens())


def count_tokens(docs: DataFrame, vocabulary: str, limit: int = 512, *, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """One row a document: doc_id, n_bytes (UTF-8), n_tokens, over_limit (n_tokens > limit).

    ``vocabulary`` is the path of a byte-level BPE .json that every executor has.  Null text is
    empty and has no tokens; repeated ids stay repeated; an empty table gives an empty result;
    other columns are ignored.  Texts are counted whole and without a shuffle; a long text is read piece by piece, but
    for one in characters beyond SAFE_TEXT that has no place to cut it at.
    """
    shared = docs.sparkSession.sparkContext.broadcast(prove_whole_tokens(vocabulary))  # the vocabulary bounds its size
    rows = docs.select(F.col(doc_id).alias("doc_id"), F.col(text).cast("string").alias("text"))
    kind = rows.schema["doc_id"].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counter = _counter(vocabulary, shared.value)
        for batch in batches:
            n = [counter.count(t.as_py() or "") for t in batch.column(2)]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(n, pa.int64())], ["doc_id", "n_bytes", "n_tokens"])

    sized = rows.select("doc_id", F.coalesce(F.octet_length("text"), F.lit(0)).cast("long").alias("n_bytes"), "text")
    counted = map_batches(sized, run, f"doc_id {kind}, n_bytes long, n_tokens long")
    return counted.withColumn("over_limit", F.col("n_tokens") > limit)
