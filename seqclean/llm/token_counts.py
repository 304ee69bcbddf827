"""Token counts by a two-tier lookup of pre-token lengths, all on the map side.

Tier one is a compact broadcast table: 64-bit hashes of frequent pre-tokens,
sorted, with the number of tokens of each. It holds the pre-tokens that are one
entry of the vocabulary and those of the words most frequent over all documents. The latter are found by
heavy-hitter counts: a task counts what stands between white space in a summary of KEPT entries, whose smallest give way,
and hands on its HANDED largest; only these bounded summaries meet.
Tier two is the worker's cache: a pre-token that misses the table is encoded
once and remembered. Texts' pre-tokens are never shuffled. Counts are exact whatever
the table holds; it only saves encoding.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import regex
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .bpe_chunks import UNUSUAL, _byte_alphabet, _read, _Shared
from .common import map_arrow, worker_cache

# Pattern of byte-level pre-tokenisation (fixed value).
PRE_TOKEN = regex.compile(r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+")
#: Entries of a task's summary, those of them it hands on, and those of the table that come from all summaries.
KEPT, HANDED, FREQUENT = 65_536, 4_096, 32_768
#: Entries of a worker's cache; a full cache starts anew.
CACHE = 200_000
#: Characters of a text whose pre-tokens are held at a time, roughly: pieces end before a space that follows a letter, where none can span.
PIECE = 1 << 20
_EDGE = regex.compile(r"(?<=[A-Za-z]) ")
#: Characters after which a token run is counted by the library instead of the cache.
LONG = 256


class LengthTable:
    """Hash to length of frequent pre-tokens, as two arrays; 9 bytes an entry."""

    def __init__(self, lengths: dict[str, int]):
        keys = np.array([xxhash.xxh3_64_intdigest(k.encode("utf-8", "surrogatepass")) for k in lengths], dtype=np.uint64)
        order = np.argsort(keys, kind="stable")
        self.keys = keys[order]
        self.values = np.minimum(np.fromiter(lengths.values(), dtype=np.int64, count=len(lengths))[order], 255).astype(np.uint8)
        twice = np.zeros(len(keys), dtype=bool)  # entries whose hashes clash leave the table: they would be misread
        same = self.keys[1:] == self.keys[:-1]
        twice[1:] |= same
        twice[:-1] |= same
        keep = ~twice & (self.values < 255)
        self.keys, self.values = self.keys[keep], self.values[keep]

    def __len__(self) -> int:
        return len(self.keys)


def pieces(text: str) -> Iterator[str]:
    """A text in pieces of about PIECE characters that no pre-token spans."""
    at = 0
    while len(text) - at > PIECE and (m := _EDGE.search(text, at + PIECE)):
        yield text[at : m.start()]
        at = m.start()
    yield text[at:] if at else text


def pre_tokens(tok, text: str) -> Iterator[list[str]]:
    """The pre-tokens of a text, a piece at a time; the library splits where its classes may differ from ours."""
    for piece in pieces(text):
        if not piece.isascii() and UNUSUAL.search(piece):
            yield [piece[a:b] for _, (a, b) in tok.pre_tokenizer.pre_tokenize_str(piece)]
        else:
            yield PRE_TOKEN.findall(piece)


class TokenCounter:
    def __init__(self, tokenizer_json: str, table: LengthTable | None):
        from tokenizers import Tokenizer

        self.tok = Tokenizer.from_str(tokenizer_json)
        self.tok.no_truncation()
        self.tok.no_padding()
        self.model = self.tok.model
        added = sorted((t.content for t in self.tok.get_added_tokens_decoder().values()), key=len, reverse=True)
        self.special = regex.compile("|".join(map(regex.escape, added))) if added else None
        self.alphabet = _byte_alphabet()
        self.frequent = dict(zip(table.keys.tolist(), table.values.tolist())) if table is not None else {}
        self.cache: dict[str, int] = {}
        self.missed = 0

    def length(self, pre: str) -> int:
        """Tokens of a pre-token: worker's cache, then the broadcast table, then the model."""
        raw = pre.encode("utf-8", "surrogatepass")
        n = self.frequent.get(xxhash.xxh3_64_intdigest(raw))
        if n is None:
            self.missed += 1
            n = len(self.model.tokenize("".join([self.alphabet[b] for b in raw])))
        if len(pre) <= LONG:
            if len(self.cache) >= CACHE:
                self.cache.clear()
            self.cache[pre] = n
        return n

    def _plain(self, text: str) -> int:
        total, known = 0, self.cache.get
        for some in pre_tokens(self.tok, text):
            for pre in some:
                total += known(pre) or self.length(pre)
        return total

    def count(self, text: str | None) -> int:
        text, total, at = text or "", 0, 0
        for m in self.special.finditer(text) if self.special else ():
            total += self._plain(text[at : m.start()]) + 1
            at = m.end()
        return total + self._plain(text[at:] if at else text)


def length_table(docs: DataFrame, tokenizer_json: str) -> LengthTable:
    """The first tier: whole-vocabulary pre-tokens, and the most frequent ones of all documents."""
    from tokenizers import Tokenizer

    tok = Tokenizer.from_str(tokenizer_json)
    back = {c: b for b, c in enumerate(_byte_alphabet())}
    lengths: dict[str, int] = {}
    for token in tok.get_vocab(with_added_tokens=False):
        raw = bytes(back[c] for c in token if c in back)
        try:
            word = raw.decode()
        except UnicodeDecodeError:
            continue
        if len(token) == len(raw) and PRE_TOKEN.fullmatch(word):
            lengths[word] = len(tok.model.tokenize(token))

    def often(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: Counter[str] = Counter()
        for batch in batches:
            for text in batch.column(0):
                for piece in pieces(text.as_py() or ""):
                    seen.update(piece.split())
                if len(seen) > 2 * KEPT:
                    seen = Counter(dict(seen.most_common(KEPT)))
        top = [(k, c) for k, c in seen.most_common(HANDED) if c > 1 and len(k) <= LONG]
        yield pa.RecordBatch.from_arrays([pa.array([k for k, _ in top], pa.string()), pa.array([c for _, c in top], pa.int64())], names=["word", "c"])

    counts = map_arrow(docs.select("text"), often, "word string, c long").groupBy("word").agg(F.sum("c").alias("c"))
    alphabet = _byte_alphabet()
    for (word,) in counts.orderBy(F.desc("c"), "word").limit(FREQUENT).select("word").collect():
        for pre in (p for some in pre_tokens(tok, " " + word) for p in some):
            if pre not in lengths:
                lengths[pre] = len(tok.model.tokenize("".join([alphabet[b] for b in pre.encode()])))
    return LengthTable(lengths)


_COUNTERS: dict[str, TokenCounter] = worker_cache(__name__)


def token_counts(docs: DataFrame, tokenizer_path: str, limit: int = 1024) -> DataFrame:
    """Per document: doc_id, n_bytes (UTF-8), n_tokens, over_limit (n_tokens > limit).

    The whole text is counted; a null text is empty. Special strings inside a
    text count as their one token, as the library's default is. Repeated rows and
    null ids give a row each; other columns are ignored; no rows give none.
    """
    spark, json = docs.sparkSession, _read(tokenizer_path)
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    shared, table = _Shared(spark, json), spark.sparkContext.broadcast(length_table(rows, json))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        if shared.id not in _COUNTERS:
            _COUNTERS.clear()
            _COUNTERS[shared.id] = TokenCounter(shared.value, table.value)
        counter = _COUNTERS[shared.id]
        for batch in batches:
            n = [counter.count(t.as_py()) for t in batch.column(1)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(n, pa.int64()), batch.column(2)], names=["doc_id", "n_tokens", "n_bytes"])

    sized = rows.select("doc_id", "text", F.octet_length(F.coalesce("text", F.lit(""))).cast("long").alias("n_bytes"))
    found = map_arrow(sized, run, "doc_id long, n_tokens long, n_bytes long")
    return found.select("doc_id", "n_bytes", "n_tokens", (F.col("n_tokens") > limit).alias("over_limit"))
