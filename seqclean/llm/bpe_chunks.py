"""BPE encoding and decoding with reuse of content-defined chunks.

A rolling hash over a window of characters cuts every text where its content
says so, hence texts that share a passage share its chunks.

1. All texts are cut, and the 64-bit hashes of their chunks are counted; only hashes and counts are
   shuffled, after counting on the map side.
2. The chunks that occur most, SHARED of them, are picked up from the texts and each encoded once, in a table that
   is broadcast. Its bytes are bounded: a shared chunk has at most SHARED_CHARS characters.
3. Texts are encoded chunk by chunk: a chunk is looked up by its whole text in the shared table and then among those
   the worker has kept, and encoded on its own otherwise.
4. A cut may fall inside a word, so each join is repaired: the words that are still open before the cut are encoded
   again with the next chunk's first words, then with twice as many, ... until a whole word of the result stands where
   a word of the chunk on its own stands, with the same ids. From there on the chunk's own ids hold, because a
   word depends on what follows its start only. Where no word agrees, the open stretch grows by the whole chunk.

Which chunks are shared or kept only saves work; ids are the same for any choice.
"""

from __future__ import annotations

import hashlib
import unicodedata
import uuid
from collections import Counter
from collections.abc import Iterator, Sequence

import numpy as np
import pyarrow as pa
import regex
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import map_arrow, worker_cache

#: Characters the rolling hash sees, and the mean chunk length is 1 / density.
WINDOW, DENSITY_BITS = 8, 9
#: Chunks of the shared table and most characters of each: with ids and tokens a chunk takes about 2 KB, and no more than 20 KB.
SHARED, SHARED_CHARS = 8_192, 2_048
#: Entries of the worker's cache of chunks, which starts anew when full, and of either half of its cache of words.
CHUNKS, WORDS = 1_000, 80_000
#: Characters of a word that may be kept.
WORD_CHARS = 64
#: Characters of a text that are cut and encoded at a time.
PIECE = 1 << 19
#: Hashes that a task counts before it hands them on.
COUNTED = 200_000

# Pattern of the tokenizer file (fixed value).
WORD = regex.compile(r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+")
#: Characters from its start that decide whether a word is one of the pattern's fixed ones.
LOOK = 3
# Outside these blocks, or at the capital sigma, classes, letter case or composition may differ from the library's, which is asked then.
UNUSUAL = regex.compile(r"[^\u0000-\u02FF\u0370-\u03A2\u03A4-\u0482\u048A-\u052F\u2010-\u2027\u2030-\u205E\u20A0-\u20BF\u4E00-\u9FFF]")
_MULTIPLY = np.uint32(0x9E3779B1)


def cuts(text: str) -> list[int]:
    """Positions where the rolling hash of the last WINDOW characters has its low bits at zero."""
    if len(text) <= WINDOW:
        return []
    c = np.frombuffer(text.encode("utf-32-le", "surrogatepass"), dtype=np.uint32)
    h = np.zeros(len(c) - WINDOW + 1, dtype=np.uint32)
    for k in range(WINDOW):
        h = h * _MULTIPLY + c[k : len(c) - WINDOW + 1 + k]
    h ^= h >> np.uint32(15)
    h *= _MULTIPLY
    at = np.flatnonzero(h >> np.uint32(32 - DENSITY_BITS) == 0) + WINDOW
    return at[at < len(c)].tolist()


def chunks_of(text: str) -> Iterator[str]:
    """Normal text cut into chunks, a bounded piece at a time."""
    for at in range(0, len(text), PIECE):
        piece = text[at : at + PIECE]
        start = 0
        for cut in [*cuts(piece), len(piece)]:
            yield piece[start:cut]
            start = cut


class Chunk:
    """A stretch of normal text encoded on its own: its words, their ids and tokens, and how many of them are settled.

    Between words is white space only, so that a word's place follows from the words before it, or behind it.
    """

    __slots__ = ("text", "words", "ids", "tokens", "settled", "rest", "inner")

    def __init__(self, text: str, words: list[str], ids: Sequence[bytes], tokens: Sequence[str]):
        self.text, self.words, self.ids, self.tokens = text, words, ids, tokens
        # settled words stay as they are whatever follows: they end before the stretch and leave the pattern's fixed words enough to look at
        n, length, rest = len(words), len(text), ""
        end = length
        while n:
            at = text.rfind(words[n - 1], 0, end)
            if at + len(words[n - 1]) < length and at + LOOK <= length:
                break
            n, end, rest = n - 1, at, text[at:]
        self.settled, self.rest = n, rest
        # what most uses need in one piece: the settled words but the first
        self.inner = (b"".join(ids[1:n]), " ".join(tokens[1:n]))

    def places(self, most: int) -> list[tuple[int, int]]:
        """Start and end of the first ``most`` words."""
        out, at = [], 0
        for w in self.words[:most]:
            at = self.text.index(w, at)
            out.append((at, at + len(w)))
            at += len(w)
        return out

    def packed(self) -> tuple:
        """Lengths of words, numbers of their ids, the ids as 32-bit numbers, and the tokens: what ``unpacked`` makes the chunk of again."""
        as_bytes = lambda xs: np.array(xs, dtype="<u4").tobytes()
        starts = [a for a, _ in self.places(len(self.words))]
        return as_bytes(starts + [len(w) for w in self.words]), as_bytes([len(x) // 4 for x in self.ids]), b"".join(self.ids), " ".join(self.tokens)

    @classmethod
    def unpacked(cls, text: str, spans: bytes, counts: bytes, ids: bytes, tokens: str) -> Chunk:
        edges, each = np.frombuffer(spans, dtype="<u4").tolist(), np.frombuffer(counts, dtype="<u4").tolist()
        at = [0, *np.cumsum(each).tolist()] if each else [0]
        values = tokens.split(" ")
        half = len(edges) // 2
        words = [text[a : a + n] for a, n in zip(edges[:half], edges[half:])]
        return cls(text, words, tuple(ids[4 * a : 4 * b] for a, b in zip(at, at[1:])), tuple(" ".join(values[a:b]) for a, b in zip(at, at[1:])))


class ChunkCoder:
    """Encodes and decodes whole texts as the tokenizers library does for a word-end BPE file."""

    def __init__(self, tokenizer_json: str, shared: dict[str, tuple] | None = None):
        from tokenizers import Tokenizer

        self.tok = Tokenizer.from_str(tokenizer_json)
        self.tok.no_truncation()
        self.tok.no_padding()
        self.model = self.tok.model
        added = sorted((t.content for t in self.tok.get_added_tokens_decoder().values()), key=len, reverse=True)
        self.special = regex.compile("|".join(map(regex.escape, added))) if added else None
        self.special_ids = {t.content: i for i, t in self.tok.get_added_tokens_decoder().items()}
        self.to_bytes = {b: c for b, c in zip(range(256), _byte_alphabet())}
        self.words: dict[str, tuple[bytes, str]] = {}
        self.older: dict[str, tuple[bytes, str]] = {}
        self.shared = shared or {}
        self.chunks: dict[str, Chunk] = {}
        self.encoded = self.reused = self.repaired = self.widened = 0

    def normal(self, text: str) -> str:
        """The file's normaliser: canonical composition, one space for white space, lower case."""
        if text.isascii():
            return text.lower()
        if UNUSUAL.search(text):
            return self.tok.normalizer.normalize_str(text)
        return unicodedata.normalize("NFC", text).lower()

    def _word(self, word: str) -> tuple[bytes, str]:
        """Ids and tokens of a word, from the older half of the cache or the model; the cache is halved when its younger half is full."""
        found = self.older.get(word)
        if found is None:
            tokens = self.model.tokenize(word if word.isascii() and word.isprintable() else "".join(map(self.to_bytes.__getitem__, word.encode())))
            if len(tokens) == 1:
                found = (tokens[0].id.to_bytes(4, "little"), tokens[0].value)
            else:
                found = (b"".join([t.id.to_bytes(4, "little") for t in tokens]), " ".join([t.value for t in tokens]))
        if len(word) <= WORD_CHARS:
            if len(self.words) >= WORDS:
                self.older, self.words = self.words, {}
            self.words[word] = found
        return found

    def _words(self, text: str) -> list[str]:
        """The words of a stretch of normal text; the library splits where its classes may differ from ours."""
        if not text.isascii() and UNUSUAL.search(text):
            return [text[a:b] for _, (a, b) in self.tok.pre_tokenizer.pre_tokenize_str(text)]
        return WORD.findall(text)

    def alone(self, text: str) -> Chunk:
        """A stretch of normal text encoded on its own."""
        words, known = self._words(text), self.words.get
        pairs = [known(w) or self._word(w) for w in words]
        return Chunk(text, words, *(zip(*pairs) if pairs else ((), ())))

    def _chunk(self, text: str) -> Chunk:
        found = self.chunks.get(text)
        if found is not None:
            self.reused += 1
            return found
        packed = self.shared.get(text)
        if packed is not None:
            self.reused += 1
            found = Chunk.unpacked(text, *packed)
        else:
            self.encoded += 1
            found = self.alone(text)
        if len(text) <= SHARED_CHARS:  # a chunk without cuts may be a long text: it isn't kept
            if len(self.chunks) >= CHUNKS:
                self.chunks.clear()
            self.chunks[text] = found
        return found

    def _joined(self, before: str, chunk: Chunk) -> tuple[bytes, str, int | None, str]:
        """Repair of a join: ids and tokens of what precedes the first agreeing word of ``chunk``, that word's number, and the open text.

        Without an agreeing word the number is None, and the open text is what even the whole chunk leaves unsettled.
        """
        self.repaired += 1
        shift, take = len(before), 3  # the open word, a word that may agree, and one that settles it
        while True:
            whole = take >= len(chunk.words)
            own = chunk.places(take)
            window = self.alone(before + (chunk.text if whole else chunk.text[: own[-1][1]]))
            at = {place: k for k, place in enumerate(own) if k < chunk.settled}
            for n, (a, b) in enumerate(window.places(window.settled)):
                k = at.get((a - shift, b - shift))
                if k is not None and chunk.ids[k] == window.ids[n]:
                    return b"".join(window.ids[:n]), " ".join(window.tokens[:n]), k, ""
            if whole:
                return b"".join(window.ids[: window.settled]), " ".join(window.tokens[: window.settled]), None, window.rest
            take *= 2
            self.widened += 1

    def _plain(self, text: str) -> Iterator[tuple[bytes, str]]:
        """Ids and tokens of normal text without special strings, in order."""
        left = ""  # words whose encoding isn't settled yet
        for stretch in chunks_of(text):
            chunk, own = self._chunk(stretch), 0
            if left:
                ids, tokens, own, left = self._joined(left, chunk)
                yield ids, tokens
                if own is None:
                    continue
            if own == 0 and chunk.settled:
                yield chunk.ids[0], chunk.tokens[0]
            if own <= 1:
                yield chunk.inner
            else:
                yield b"".join(chunk.ids[own : chunk.settled]), " ".join(chunk.tokens[own : chunk.settled])
            left = chunk.rest
        if left:
            last = self.alone(left)
            yield b"".join(last.ids), " ".join(last.tokens)

    def stretches(self, text: str | None) -> Iterator[tuple[str, str | None]]:
        """Normal text and the special string behind it, if any."""
        text, at = text or "", 0
        for m in self.special.finditer(text) if self.special else ():
            yield self.normal(text[at : m.start()]), m[0]
            at = m.end()
        yield self.normal(text[at:] if at else text), None

    def parts(self, text: str | None) -> Iterator[tuple[bytes, str]]:
        """Little-endian 32-bit ids and space-separated tokens of a text, piece by piece."""
        for plain, special in self.stretches(text):
            yield from self._plain(plain)
            if special is not None:
                yield self.special_ids[special].to_bytes(4, "little"), special

    def chunks_in(self, text: str | None) -> Iterator[str]:
        """The chunks that ``parts`` will look up."""
        for plain, _ in self.stretches(text):
            yield from chunks_of(plain)

    def encode(self, text: str | None) -> np.ndarray:
        return np.frombuffer(b"".join(ids for ids, _ in self.parts(text)), dtype="<u4")

    def decode(self, text: str | None) -> str:
        """What the library's decode gives for these ids: the file has no decoder, so tokens joined by spaces."""
        return " ".join(t for _, t in self.parts(text) if t)

    def digest(self, text: str | None) -> tuple[int, str, str]:
        """Number of ids, SHA-256 of the ids and of the decoded text; nothing whole is held."""
        n, ids_hash, text_hash = 0, hashlib.sha256(), hashlib.sha256()
        for ids, tokens in self.parts(text):
            if tokens:
                ids_hash.update(ids)
                text_hash.update((" " + tokens if n else tokens).encode())
                n += len(ids) // 4
        return n, ids_hash.hexdigest(), text_hash.hexdigest()


def _byte_alphabet() -> list[str]:
    """The printable stand-ins of byte-level BPE: printable Latin-1 bytes stay, the others move up from 256."""
    keep = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    moved = iter(range(256, 512))
    return [chr(b if b in keep else next(moved)) for b in range(256)]


_CODERS: dict[str, ChunkCoder] = worker_cache(__name__)


def worker_coder(shared) -> ChunkCoder:
    """The worker's coder for a broadcast tokenizer file and chunk table; lives as long as the worker."""
    if shared.id not in _CODERS:
        _CODERS.clear()
        _CODERS[shared.id] = ChunkCoder(*shared.value)
    return _CODERS[shared.id]


class _Shared:
    """A broadcast value with an id that names the worker's cache entry."""

    def __init__(self, spark, value):
        self.cast = spark.sparkContext.broadcast(value)
        self.id = uuid.uuid4().hex

    @property
    def value(self):
        return self.cast.value


def _read(path: str) -> str:
    with open(path, encoding="utf-8") as f:
        return f.read()


def _hash(chunk: str) -> int:
    return xxhash.xxh3_64_intdigest(chunk.encode()) - (1 << 63)


def shared_chunks(texts: DataFrame, tokenizer_json: str, most: int | None = None) -> dict[str, tuple]:
    """The ``most`` chunks that occur most in all of ``texts`` (column text), twice at least, each encoded once, by their text.

    Chunks of more than SHARED_CHARS characters are left out. Hashes are shuffled, not texts; of the texts only those of
    chosen chunks leave their task, once a task.
    """
    most = SHARED if most is None else most
    spark = texts.sparkSession
    file = _Shared(spark, (tokenizer_json,))

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder, seen = worker_coder(file), Counter()

        def handed() -> pa.RecordBatch:
            found = pa.RecordBatch.from_arrays([pa.array(list(seen), pa.int64()), pa.array(list(seen.values()), pa.int64())], names=["h", "n"])
            seen.clear()
            return found

        for batch in batches:
            for text in batch.column(0):
                seen.update(_hash(c) for c in coder.chunks_in(text.as_py()) if 0 < len(c) <= SHARED_CHARS)
                if len(seen) > COUNTED:
                    yield handed()
        yield handed()

    counts = map_arrow(texts, count, "h long, n long").groupBy("h").agg(F.sum("n").alias("n")).where("n > 1")
    often = spark.sparkContext.broadcast({r["h"] for r in counts.orderBy(F.desc("n"), "h").limit(most).collect()})

    def pick(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder, met = worker_coder(file), {}
        for batch in batches:
            for text in batch.column(0):
                for c in coder.chunks_in(text.as_py()):
                    if 0 < len(c) <= SHARED_CHARS and (h := _hash(c)) in often.value:
                        met.setdefault(h, c)
        yield pa.RecordBatch.from_arrays([pa.array(list(met), pa.int64()), pa.array(list(met.values()), pa.string())], names=["h", "chunk"])

    def encode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder = worker_coder(file)
        for batch in batches:
            parts = zip(*(coder.alone(c.as_py()).packed() for c in batch.column(0))) if batch.num_rows else ((), (), (), ())
            kinds = (pa.binary(), pa.binary(), pa.binary(), pa.string())
            yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(p, k) for p, k in zip(parts, kinds))], names=["chunk", "spans", "counts", "ids", "tokens"])

    if not often.value:
        return {}
    chosen = map_arrow(texts, pick, "h long, chunk string").groupBy("h").agg(F.min("chunk").alias("chunk")).select("chunk")
    encoded = map_arrow(chosen, encode, "chunk string, spans binary, counts binary, ids binary, tokens string")
    return {r["chunk"]: (bytes(r["spans"]), bytes(r["counts"]), bytes(r["ids"]), r["tokens"]) for r in encoded.collect()}


def _prepared(docs: DataFrame, tokenizer_path: str) -> tuple[DataFrame, _Shared]:
    json = _read(tokenizer_path)
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    return rows, _Shared(docs.sparkSession, (json, shared_chunks(rows.select("text"), json)))


def bpe_digests(docs: DataFrame, tokenizer_path: str) -> DataFrame:
    """Per document: doc_id, n_tokens, ids_sha256, decoded_sha256 of the whole text.

    A null text counts as empty (no ids, the digests of nothing). Repeated rows
    and null ids give a row each; other columns are ignored. Special strings in
    a text become their special ids, as the library does by default.
    """
    rows, shared = _prepared(docs, tokenizer_path)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder = worker_coder(shared)
        for batch in batches:
            found = [coder.digest(t.as_py()) for t in batch.column(1)]
            n, ids, decoded = zip(*found) if found else ((), (), ())
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(n, pa.int64()), pa.array(ids, pa.string()), pa.array(decoded, pa.string())], names=["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"])

    return map_arrow(rows, run, "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string")


def bpe_encode_decode(docs: DataFrame, tokenizer_path: str) -> DataFrame:
    """Per document: doc_id, ids array<int> and the decoded text; same rules as ``bpe_digests``."""
    rows, shared = _prepared(docs, tokenizer_path)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder = worker_coder(shared)
        for batch in batches:
            for at in range(0, batch.num_rows, 64):
                part = batch.slice(at, 64)
                texts = part.column(1).to_pylist()
                ids = pa.array([coder.encode(t).astype(np.int32) for t in texts], pa.list_(pa.int32()))
                yield pa.RecordBatch.from_arrays([part.column(0), ids, pa.array([coder.decode(t) for t in texts], pa.string())], names=["doc_id", "ids", "decoded"])

    return map_arrow(rows, run, "doc_id long, ids array<int>, decoded string")
