"""BPE encoding and decoding with reuse of content-defined chunks.

A rolling hash over the bytes of a text places chunk borders where its low bits are zero, moved to white space, so equal
passages have equal chunks wherever they stand. Chunks are counted over the corpus by their hashes; those that save most,
a bounded number, are encoded once each and sent out with their ids, so documents of all tasks share them. Other chunks are
encoded where they stand; a worker holds the ones it meets again, and the words of the rest.

Ids of chunks are joined. If the tokenizer drops white space, no token crosses it, so the ids of two chunks cut there are
those of both together; that is tried out when a tokenizer is loaded. Otherwise every join is repaired: a window around it is
encoded anew, and made wider, until its first and last piece have the very tokens they have in the chunks to the left and
right; what lies between comes from the window.
"""

from __future__ import annotations

import bisect
import hashlib
import os
from array import array
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import SLICE, WHITE, powers, slices, text_buffer, texts, token_hashes, trim

_WINDOW = 16  # bytes under the rolling hash
_PROBES = ["a", "it's", "Word", "12 3", "Å\u00a0é", "日本語 x", "<|endoftext|>", "don't!?", "ﬀ İ ß", "😀👍🏽"]
_BLANKS = [" ", "  ", "\n", " \n\t ", "\x0b\x0c", "\r\n"]

class Recent:
    """A map of bounded size in two generations: what is used moves to the new one, the old one is dropped whole."""

    def __init__(self, most: int):
        self.most = most
        self.new: dict[bytes, bytes] = {}
        self.old: dict[bytes, bytes] = {}

    def get(self, key: bytes) -> bytes | None:
        got = self.new.get(key)
        if got is None and (got := self.old.get(key)) is not None:
            self.put(key, got)
        return got

    def put(self, key: bytes, value: bytes) -> None:
        if len(self.new) >= self.most:
            self.old, self.new = self.new, {}
        self.new[key] = value


def borders(data: np.ndarray, offsets: np.ndarray, mean_chunk: int) -> np.ndarray:
    """Where texts are cut: rolling-hash borders, moved out to the white space on both sides, and ends of rows."""
    n = len(data)
    rows = offsets[1:]
    white = np.flatnonzero(WHITE[data])
    if n <= _WINDOW or not len(white):
        return np.unique(np.concatenate([offsets, [0, n]]))
    up, down = powers(n + 1)
    sums = np.zeros(n + 1, np.uint64)
    np.cumsum((data.astype(np.uint64) + np.uint64(1)) * up[:n], out=sums[1:])
    rolled = (sums[_WINDOW:] - sums[:-_WINDOW]) * down[: n + 1 - _WINDOW]
    hits = np.flatnonzero(((rolled >> np.uint64(40)) & np.uint64(mean_chunk - 1)) == 0) + _WINDOW
    at = np.searchsorted(white, hits)  # first white space at or behind the border
    row = np.searchsorted(rows, hits, "right")
    lo, hi = offsets[row[row < len(rows)]], rows[row[row < len(rows)]]
    hits, at = hits[row < len(rows)], at[row < len(rows)]
    after = np.where(at < len(white), white[np.minimum(at, len(white) - 1)], n)
    before = np.where(at > 0, white[np.maximum(at - 1, 0)], -1)
    cuts = np.concatenate([after[after < hi], before[before >= lo]])  # a join never leaves its row
    return np.unique(np.concatenate([cuts, offsets, [0, n]]))


class ChunkCoder:
    """Encodes texts chunk by chunk, with the text that the ids of each chunk decode to."""

    def __init__(self, path: str, mean_chunk: int = 256, most: int = 8_000, most_words: int = 100_000, longest: int = 2_048):
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        self.tok = Tokenizer.from_file(path)
        self.tok.no_padding()
        self.tok.no_truncation()
        self.joins_by_space = self.tok.decoder is None
        self.names = [(self.tok.id_to_token(i) or "").encode() for i in range(self.tok.get_vocab_size())]
        self.mean_chunk, self.longest = mean_chunk, longest
        self.chunks, self.words = Recent(most), Recent(most_words)
        self.shared: dict[bytes, tuple[bytes, bytes]] = {}
        self.met = bytearray(1 << 21)  # one bit for each hash of a segment met
        self.segments = self.encoded = self.repaired = 0
        self.apart = self._drops_white_space()

    def _ids(self, text: str) -> list[int]:
        return self.tok.encode(text, add_special_tokens=False).ids

    def _drops_white_space(self) -> bool:
        """Whether texts joined by white space of any kind have the ids of the parts, and blanks have none."""
        own = {p: self._ids(p) for p in _PROBES}
        if any(self._ids(b) for b in _BLANKS):
            return False
        return all(self._ids(b + p + b + q + b) == own[p] + own[q] for b in _BLANKS for p, q in zip(_PROBES, _PROBES[1:] + _PROBES[:1]))

    def _admit(self, key: bytes) -> bool:
        """Whether a segment was met before (or takes the place of one that was)."""
        h = hash(key) & ((1 << 24) - 1)
        bit = 1 << (h & 7)
        seen = self.met[h >> 3] & bit
        self.met[h >> 3] |= bit
        return bool(seen) and len(key) <= self.longest

    def encode(self, data: np.ndarray, offsets: np.ndarray) -> list[tuple[bytes, bytes]]:
        """For each row of a buffer its ids as little-endian unsigned 32-bit integers, and what they decode to."""
        raw = data.tobytes()
        cuts = borders(data, offsets, self.mean_chunk)
        first = np.searchsorted(cuts, offsets).tolist()
        cut = cuts.tolist()
        if not self.apart:
            return [self._repaired(raw[cut[lo] : cut[hi]].decode("utf-8", "replace"), [c - cut[lo] for c in cut[lo : hi + 1]], raw[cut[lo] : cut[hi]]) for lo, hi in zip(first, first[1:])]
        keys = [raw[a:b] for a, b in zip(cut, cut[1:])]
        get, shared = self.chunks.get, self.shared.get
        values = [shared(key) or get(key) for key in keys]
        wanted = {key: key.split() for key, value in zip(keys, values) if value is None}
        self.segments += len(keys)
        self.encoded += len(wanted)
        if wanted:
            made = self._by_words(wanted)
            for i, value in enumerate(values):
                if value is None:
                    values[i] = made[keys[i]]
                    if self._admit(keys[i]):
                        self.chunks.put(keys[i], values[i])
        out = []
        for lo, hi in zip(first, first[1:]):
            ids = b"".join([v[0] for v in values[lo:hi]])
            out.append((ids, b" ".join([v[1] for v in values[lo:hi] if v[0]]) if self.joins_by_space else self.decode(ids)))
        return out

    def _by_words(self, wanted: dict[bytes, list[bytes]]) -> dict[bytes, tuple[bytes, bytes]]:
        """Segments encoded word by word; white space parts words for the tokenizer too, so the ids are the segment's."""
        get, put = self.words.get, self.words.put
        known: dict[bytes, tuple[bytes, bytes]] = {}
        fresh = []
        for word in {w for words in wanted.values() for w in words}:
            value = get(word)
            if value is None:
                fresh.append(word)
            else:
                known[word] = value
        coded = self.tok.encode_batch_fast([w.decode("utf-8", "replace") for w in fresh], add_special_tokens=False)
        for word, c in zip(fresh, coded):
            ids = array("I", c.ids).tobytes()
            known[word] = value = (ids, b" ".join([self.names[i] for i in c.ids]) if self.joins_by_space else b"")
            if len(word) <= self.longest:
                put(word, value)
        out = {}
        for key, words in wanted.items():
            values = [known[w] for w in words]
            out[key] = (b"".join([v[0] for v in values]), b" ".join([v[1] for v in values if v[0]]))
        return out

    # --- tokenizers that keep white space

    def _tokens(self, text: str, at: int) -> list[tuple[int, int]]:
        """(place, id) of each token of a text that stands at ``at``."""
        e = self.tok.encode(text, add_special_tokens=False)
        return [(at + start, i) for (start, _), i in zip(e.offsets, e.ids)]

    def _repaired(self, text: str, cuts: list[int], raw: bytes) -> tuple[bytes, bytes]:
        """The ids of a text from those of its chunks, each join encoded anew until both sides agree."""
        if len(text) != len(raw):  # cuts are bytes; they become code points
            chars = np.concatenate([[0], np.cumsum((np.frombuffer(raw, np.uint8) & 0xC0) != 0x80)])
            cuts = [int(chars[c]) for c in cuts] if raw.decode("utf-8", "ignore").encode() == raw else [0, len(text)]
        pieces = [0] + [k for k in range(1, len(text)) if text[k].isspace() and not text[k - 1].isspace()] + [len(text)]
        out: list[tuple[int, int]] = []
        for k, (lo, hi) in enumerate(zip(cuts, cuts[1:])):
            key = text[lo:hi].encode("utf-8", "replace")
            own = self.chunks.get(key)
            self.segments += 1
            if own is None:
                own = tuple(self._tokens(text[lo:hi], 0))
                self.encoded += 1
                if self._admit(key):
                    self.chunks.put(key, own)
            own = [(lo + at, i) for at, i in own]
            if not k:
                out = own
                continue
            width = 1
            while True:
                a = max(bisect.bisect_right(pieces, lo) - 1 - width, 0)
                b = min(bisect.bisect_left(pieces, lo) + width, len(pieces) - 1)
                left, right = pieces[a], min(pieces[b], hi)
                p = pieces[a + 1] if a else 0  # the first piece must agree, unless the text starts there
                q = max(x for x in (pieces[b - 1], lo) if x <= right) if right < len(text) else right
                new = self._tokens(text[left:right], left)
                inner = lambda toks, x, y: [t for t in toks if x <= t[0] < y]
                agree = (not a or (p <= lo and inner(out, left, p) == inner(new, left, p) != [])) and (right == len(text) or (q >= lo and inner(own, q, right) == inner(new, q, right) != []))
                if agree or (not a and right == hi):
                    self.repaired += 1
                    q = q if agree else right
                    out = [t for t in out if t[0] < p] + inner(new, p, q) + [t for t in own if t[0] >= q]
                    break
                width *= 2
        ids = array("I", [i for _, i in out]).tobytes()
        return ids, self.decode(ids)

    def decode(self, ids: bytes) -> bytes:
        """The text of ids in UTF-8, as the library decodes them with special tokens kept."""
        numbers = array("I", ids)
        if self.joins_by_space:  # without a decoder, tokens are joined by spaces
            return b" ".join(map(self.names.__getitem__, numbers))
        return self.tok.decode(list(numbers), skip_special_tokens=False).encode()


_coders: dict[tuple, ChunkCoder] = {}


def coder(path: str, mean_chunk: int = 256) -> ChunkCoder:
    """The worker's coder, kept from task to task."""
    key = (path, mean_chunk)
    if key not in _coders:
        _coders[key] = ChunkCoder(path, mean_chunk)
    return _coders[key]


def shared_chunks(docs: DataFrame, path: str, mean_chunk: int = 256, most: int = 20_000, longest: int = 2_048) -> dict[bytes, tuple[bytes, bytes]]:
    """The chunks that repeat and save most, at most so many and so long each, with their ids and what these decode to.

    Chunks are counted by hash; of each one place is kept, so the texts of the chosen ones are cut out of the documents that
    hold them, and only these are read again. Each is encoded once."""
    base = texts(docs).filter("doc_id is not null")

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids = np.asarray(batch.column(0).to_numpy(zero_copy_only=False), np.int64)
            data, offsets = text_buffer(batch.column(1))
            for lo, hi in slices(offsets):
                part, bounds = data[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo]
                cuts = borders(part, bounds, mean_chunk)
                size = np.diff(cuts)
                use = np.flatnonzero((size <= longest) & (size > 16))
                h, first, n = np.unique(token_hashes(part, cuts[:-1][use], cuts[1:][use]), return_index=True, return_counts=True)
                at = cuts[:-1][use][first]
                row = np.searchsorted(bounds, at, "right") - 1
                yield pa.RecordBatch.from_arrays([pa.array(h.view(np.int64)), pa.array(n), pa.array(ids[lo + row]), pa.array(at - bounds[row]), pa.array(size[use][first])], names=["h", "n", "doc_id", "at", "size"])
        trim()

    counts = base.mapInArrow(count, "h long, n long, doc_id long, at long, size long").groupBy("h").agg(F.sum("n").alias("n"), F.min(F.struct("doc_id", "at", "size")).alias("x"))
    top = counts.filter("n > 1").orderBy(((F.col("n") - 1) * F.col("x.size")).desc(), "h").limit(most).select("h", "x.*").collect()  # at most ``most`` rows
    if not top:
        return {}
    places = docs.sparkSession.createDataFrame(top, "h long, doc_id long, at long, size long").groupBy("doc_id").agg(F.collect_list(F.struct("h", "at", "size")).alias("xs"))

    def code(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = coder(path, mean_chunk)
        for batch in batches:
            data, offsets = text_buffer(batch.column(0))
            for row, xs in enumerate(batch.column(1).to_pylist()):
                text = data[offsets[row] : offsets[row + 1]]
                keys = [text[x["at"] : x["at"] + x["size"]].tobytes() for x in xs]
                made = own._by_words({k: k.split() for k in keys})
                yield pa.RecordBatch.from_arrays([pa.array(keys, pa.binary()), pa.array([made[k][0] for k in keys], pa.binary()), pa.array([made[k][1] for k in keys], pa.binary())], names=["chunk", "ids", "decoded"])

    held = base.join(F.broadcast(places), "doc_id").select("text", "xs")  # at most ``most`` documents
    coded = held.mapInArrow(code, "chunk binary, ids binary, decoded binary").toArrow()
    return dict(zip(coded.column(0).to_pylist(), zip(coded.column(1).to_pylist(), coded.column(2).to_pylist())))


def encode(docs: DataFrame, path: str, mean_chunk: int = 256, digest: bool = False, most: int = 20_000) -> DataFrame:
    """(doc_id, n_tokens, ids, decoded) for each document; with ``digest``, SHA-256 in hex in place of the two.

    Null and empty texts have no tokens and an empty decoded text. Texts of any length are encoded whole, slice by
    slice of rows; rows repeat as in the input and an empty table gives an empty one. Other columns are left behind. At most
    ``most`` chunks of at most 2 KB are shared by all tasks.
    """
    spark = docs.sparkSession
    sent = spark.sparkContext.broadcast(shared_chunks(docs, path, mean_chunk, most) if most and coder(path).apart else {})

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = coder(path, mean_chunk)
        own.shared = sent.value
        for batch in batches:
            data, offsets = text_buffer(batch.column(1))
            n, ids, decoded = [], [], []

            def made(lo: int = 0, hi: int | None = None) -> pa.RecordBatch:
                return pa.RecordBatch.from_arrays(
                    [batch.column(0).slice(lo, (hi or 0) - lo), pa.array(n, pa.int64()), pa.array(ids), pa.array(decoded)], names=names
                )

            for lo, hi in slices(offsets, SLICE // 2):
                for code, text in own.encode(data[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo]):
                    n.append(len(code) // 4)
                    if digest:
                        ids.append(hashlib.sha256(code).hexdigest())
                        decoded.append(hashlib.sha256(text).hexdigest())
                    else:
                        ids.append(np.frombuffer(code, "<u4").astype(np.int32))
                        decoded.append(text.decode())
                if not digest:  # whole ids are large: sent slice by slice
                    yield made(lo, hi)
                    n, ids, decoded = [], [], []
            if digest and n:
                yield made(0, batch.num_rows)
        trim()

    names = ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"] if digest else ["doc_id", "n_tokens", "ids", "decoded"]
    kinds = "ids_sha256 string, decoded_sha256 string" if digest else "ids array<int>, decoded string"
    return texts(docs).mapInArrow(run, f"doc_id long, n_tokens long, {kinds}")


def decode(coded: DataFrame, path: str, id_col: str = "doc_id", ids_col: str = "ids") -> DataFrame:
    """(doc_id, decoded): the texts of id arrays; null and empty arrays give an empty text."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = coder(path)
        for batch in batches:
            out = [own.decode(array("I", x or []).tobytes()).decode() for x in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(out, pa.string())], names=["doc_id", "decoded"])

    cols = coded.select(coded[id_col].cast("long").alias("doc_id"), coded[ids_col].cast("array<int>").alias("ids"))
    return cols.mapInArrow(run, "doc_id long, decoded string")
