"""Shared text tools of the corpus operators: byte tables, word hashes, tokenising, shared storage."""

from __future__ import annotations

import functools
import itertools
import os
import re
import uuid
import zlib

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

#: ASCII white space as the operators' contracts have it: space and 0x09-0x0D.
SPACE = np.zeros(256, dtype=bool)
SPACE[[0x20, *range(0x09, 0x0E)]] = True
#: Lower case of A-Z; other bytes stay.
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32

#: Where a text may be cut before tokenising, and texts in which some space stands beside white space.
_CUT = re.compile(r"(?<=\S) (?=\S)")
_UNEVEN = re.compile(r"\s\s|^\s|\s\Z")
_ENDS = "!.,*#$%&|;:?)"
_PAIRS = ("  ", " \n", "\n ", "\n\n", *"\t\r\x0b\x0c\x1c\x1d\x1e\x1f")
_WIDE = [chr(i) for i in range(128, 0x3001) if chr(i).isspace()]

_BASE = 0x9E3779B97F4A7C15 | 1
_MASK = (1 << 64) - 1


def mix64(x: np.ndarray) -> np.ndarray:
    """A finaliser of 64-bit hashes (bijective)."""
    x = x.astype(np.uint64, copy=True)
    x ^= x >> np.uint64(33)
    x *= np.uint64(0xFF51AFD7ED558CCD)
    x ^= x >> np.uint64(29)
    x *= np.uint64(0xC4CEB9FE1A85EC53)
    x ^= x >> np.uint64(32)
    return x


_POW: dict[int, np.ndarray] = {}


def powers(n: int, base: int = _BASE) -> np.ndarray:
    """base**0 .. base**(n-1) modulo 2**64, grown by doubling and kept up to a few million entries."""
    have = _POW.get(base)
    if have is None or len(have) < n:
        size = 1 << max(12, (n - 1).bit_length())
        have = np.ones(size, dtype=np.uint64)
        step, filled = np.uint64(base & _MASK), 1
        while filled < size:
            have[filled : 2 * filled] = have[:filled] * step
            filled *= 2
            step = np.uint64(pow(base, filled, 1 << 64))
        if size <= 1 << 22:
            _POW[base] = have
    return have[:n]


def joined(texts: list[bytes], gap: bytes = b"\n") -> tuple[np.ndarray, np.ndarray]:
    """All texts in one array of bytes, each followed by the gap; and the starts (one more than texts)."""
    lengths = np.fromiter((len(t) + len(gap) for t in texts), dtype=np.int64, count=len(texts))
    starts = np.concatenate([[0], np.cumsum(lengths)])
    return np.frombuffer(gap.join(texts) + gap if texts else b"", dtype=np.uint8), starts


def words(data: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Starts and ends of the words (runs of bytes that are not white space)."""
    edge = np.flatnonzero(np.diff(np.concatenate([[True], SPACE[data], [True]]).view(np.int8)))
    return edge[0::2], edge[1::2]


def span_hashes(data: np.ndarray, starts: np.ndarray, ends: np.ndarray, base: int = _BASE) -> np.ndarray:
    """64-bit hashes of data[start:end]; equal spans have equal hashes wherever they lie."""
    n = len(data)
    if not n:
        return np.zeros(len(starts), dtype=np.uint64)
    pw = powers(n + 1, base)
    prefix = np.zeros(n + 1, dtype=np.uint64)
    np.cumsum((data.astype(np.uint64) + np.uint64(1)) * pw[:n], out=prefix[1:])
    # the difference is base**start times the hash: divide by the inverse power
    inverse = powers(n + 1, pow(base, -1, 1 << 64))
    return mix64((prefix[ends] - prefix[starts]) * inverse[starts] + (ends - starts).astype(np.uint64) * np.uint64(0xD6E8FEB86659FD93))


def to_bytes(text) -> bytes:
    """UTF-8 of a text; null counts as empty."""
    return b"" if text is None else text.encode("utf-8", "surrogatepass") if isinstance(text, str) else bytes(text)


def uneven(text: str) -> bool:
    """Whether some white space stands beside white space or at an end, so that the text isn't cut at every space and newline."""
    if text.isascii() or not any(c in text for c in _WIDE):
        return text[:1] in (" ", "\n") or text[-1:] in (" ", "\n") or any(p in text for p in _PAIRS)
    return _UNEVEN.search(text) is not None


class Encoder:
    """Ids of whole texts by a file of the tokenizers library, as little-endian unsigned 32-bit integers.

    A space between two characters that are no white space always starts a new pre-token in the kinds
    of file that the operators use, and a newline there is one of its own or counts as a space. So texts are
    cut there, each distinct piece goes to the library once, and the pieces' ids are put together again.
    New pieces go to it many at a time in one text: where the vocabulary marks word starts with the space itself
    the marks give the pieces back; where it marks word ends they do so for pieces of letters, and a control
    character stands between the others. A count that doesn't fit sends the pieces one by one. The ids of what is
    known lie in one array, with a slot per piece; `limit` bounds the slots.
    """

    def __init__(self, path: str, plain_specials: bool = False, limit: int = 600_000):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        if plain_specials:
            self.tokenizer.encode_special_tokens = True
        self.limit = limit
        vocabulary = self.tokenizer.get_vocab(with_added_tokens=True)
        self.size = max(vocabulary.values()) + 1
        self.starts = np.zeros(self.size, dtype=bool)
        self.starts[[i for t, i in vocabulary.items() if t[0] == "\u0120"]] = True
        self.spaced = self.starts.sum() > 100
        self.finals = np.zeros(self.size, dtype=bool)
        self.finals[[i for t, i in vocabulary.items() if t.endswith("</w>")]] = True
        # only where the file lower-cases, or takes newlines for spaces, by itself
        self.folds = self._ids(["The ABC XYZ It'S"]) == self._ids(["the abc xyz it's"])
        self.flat_lines = self._ids(["a\nb.\nc"]) == self._ids(["a b. c"])
        self.line = self._ids(["\n"])[0]
        self.mark = [] if self.spaced else self._ids(["a \x01 a"])[0][1:-1]
        self._forget()

    def _forget(self) -> None:
        self.known: dict[str, int] = {}  # piece: slot
        self.ends: dict[str, int] = {}  # punctuation behind a letter: slot
        self.slots, self.ids, self.edges = 0, np.empty(1 << 16, dtype="<u4"), np.zeros(1 << 14, dtype=np.int64)

    def _ids(self, texts: list[str]) -> list[list[int]]:
        return [e.ids for e in self.tokenizer.encode_batch_fast(texts, add_special_tokens=False)]

    def _many(self, pieces: list[str], line: bool) -> tuple[np.ndarray, np.ndarray]:
        """Ids of pieces that each follow a space, or are a newline and more, one after another, and their numbers."""
        if self.spaced or line:
            ids = np.asarray(self._ids(["".join(pieces) if line else " " + " ".join(pieces)])[0], dtype="<u4")
            at = np.flatnonzero(ids == self.line[0] if line else self.starts[ids]) if not line or len(self.line) == 1 else ()
            if len(at) == len(pieces) and at[0] == 0:
                return ids, np.diff(np.append(at, len(ids)))
        elif pieces[0].isalpha():  # at least one word end each, so exactly one if the count fits
            ids = np.asarray(self._ids([" ".join(pieces)])[0], dtype="<u4")
            at = np.flatnonzero(self.finals[ids])
            if len(at) == len(pieces) and at[-1] == len(ids) - 1:
                return ids, np.diff(at, prepend=-1)
        elif len(self.mark) == 1 and not any("\x01" in p for p in pieces):
            ids = np.asarray(self._ids([" \x01 ".join(pieces)])[0], dtype="<u4")
            apart = ids == self.mark[0]
            if np.count_nonzero(apart) == len(pieces) - 1:
                return ids[~apart], np.diff(np.concatenate([[-1], np.flatnonzero(apart), [len(ids)]])) - 1
        return self._flat(self._ids(pieces if line else [" " + p for p in pieces]))

    @staticmethod
    def _flat(ids: list[list[int]]) -> tuple[np.ndarray, np.ndarray]:
        return np.fromiter(itertools.chain.from_iterable(ids), dtype="<u4"), np.fromiter(map(len, ids), dtype=np.int64, count=len(ids))

    def _add(self, ids: np.ndarray, sizes: np.ndarray) -> int:
        """New slots; returns the first."""
        first, filled = self.slots, int(self.edges[self.slots])
        for name, least in (("ids", filled + len(ids)), ("edges", first + len(sizes) + 1)):
            have = getattr(self, name)
            if len(have) < least:
                grown = np.zeros(max(least, len(have) * 3 // 2), dtype=have.dtype)
                grown[: len(have)] = have
                setattr(self, name, grown)
        self.ids[filled : filled + len(ids)] = ids
        self.edges[first + 1 : first + 1 + len(sizes)] = filled + np.cumsum(sizes)
        self.slots += len(sizes)
        return first

    def _found(self, pieces: list[str]) -> np.ndarray:
        """Slots of the pieces; -1 where unknown."""
        return np.fromiter(map(self.known.get, pieces, itertools.repeat(-1)), dtype=np.int64, count=len(pieces))

    def _gathered(self, slots: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Ids of the slots, one after another, and their numbers."""
        low = self.edges[slots]
        sizes = self.edges[slots + 1] - low
        before = np.cumsum(sizes) - sizes
        return self.ids[np.repeat(low - before, sizes) + np.arange(int(sizes.sum()))], sizes

    def _end(self, end: str) -> int:
        if end not in self.ends:
            whole, letter = self._ids(["a" + end, "a"])
            self.ends[end] = self._add(*self._flat([whole[len(letter) :]]))
        return self.ends[end]

    def _learn(self, pieces: list[str]) -> None:
        """Slots for unknown pieces, all different."""
        # punctuation that ends a piece, behind an ASCII letter or digit, is a pre-token of its own; other
        # letters may be folded into marks, which join what follows
        ended, stems, whole = [], [], []
        for p in pieces:
            stem = p.rstrip(_ENDS) if p[-1:] in _ENDS else p
            if stem is not p and stem[-1:].isalnum() and stem[-1:].isascii():
                ended.append(p)
                stems.append(stem)
            else:
                whole.append(p)
        new = dict.fromkeys(whole)
        new.update(dict.fromkeys(s for s in stems if s not in self.known))
        kinds: tuple[list, list, list] = [], [], []
        for p in new:
            kinds[0 if p.isalpha() else 2 if p[:1] == "\n" else 1].append(p)
        for kind, own in enumerate(kinds):
            for at in range(0, len(own), 100):
                part = own[at : at + 100]
                first = self._add(*self._many(part, kind == 2))
                self.known.update(zip(part, range(first, first + len(part)), strict=True))
        if ended:
            after = [self._end(p[len(s) :]) for p, s in zip(ended, stems, strict=True)]
            ids, sizes = self._gathered(np.stack([self._found(stems), np.array(after)], axis=1).reshape(-1))
            first = self._add(ids, sizes.reshape(-1, 2).sum(axis=1))
            self.known.update(zip(ended, range(first, first + len(ended)), strict=True))

    def encode(self, texts: list[str]) -> list[bytes]:
        if not texts:
            return []
        if self.slots > self.limit:
            self._forget()
        if self.folds:
            texts = [t.lower() if t.isascii() or not ("\u0130" in t or "\u03a3" in t) else t for t in texts]
        even, other = [], []
        for i, t in enumerate(texts):
            (other if uneven(t) else even).append(i)
        cut = [pc.split_pattern(pa.array([texts[i].replace("\n", " " if self.flat_lines else " \n") for i in even], pa.large_string()), " ")]
        cut = pa.concat_arrays([*cut, pa.array([_CUT.split(texts[i]) for i in other], cut[0].type)])
        edge = cut.offsets.to_numpy()
        flat = cut.flatten()
        coded = pc.dictionary_encode(flat)
        own, turn = coded.dictionary.to_numpy(zero_copy_only=False).tolist(), coded.indices.to_numpy()
        # the first piece of a text follows no space
        heads = pc.dictionary_encode(flat.take(pa.array(edge[:-1])))
        inner = np.ones(len(turn), dtype=bool)
        inner[edge[:-1]] = False
        needed = np.zeros(len(own), dtype=bool)
        needed[turn[inner]] = True
        slots = self._found(own)
        missing = np.flatnonzero(needed & (slots < 0))
        new = [own[k] for k in missing.tolist()]
        # long pieces, such as whole texts without cuts, are not worth keeping, nor are first pieces
        long = [p for p in new if len(p) > 200]
        self._learn([p for p in new if len(p) <= 200] if long else new)
        mark, kept = self.slots, len(self.known)
        self._learn(long)
        slots[missing] = self._found(new)
        first = self._add(*self._flat(self._ids(heads.dictionary.to_pylist())))
        where = slots[turn]
        where[edge[:-1]] = first + heads.indices.to_numpy()
        ids, sizes = self._gathered(where)
        for p in list(itertools.islice(reversed(self.known), len(self.known) - kept)):
            del self.known[p]
        self.slots = mark
        self.ends = {k: v for k, v in self.ends.items() if v < mark}
        raw, at = ids.tobytes(), (4 * np.concatenate([[0], np.cumsum(sizes)])[edge]).tolist()
        out = [b""] * len(texts)
        for i, a, b in zip([*even, *other], at, at[1:], strict=False):
            out[i] = raw[a:b]
        return out


@functools.lru_cache(maxsize=4)
def encoder_of(path: str, plain_specials: bool = False, limit: int = 1_000_000) -> Encoder:
    """One encoder per worker process, with what it knows from earlier tasks; a piece takes some 170 bytes."""
    return Encoder(path, plain_specials, limit)


def pieces(batches, max_bytes: int = 1 << 20, column: str = "text"):
    """Arrow batches cut to runs of rows whose text has about so many bytes (a longer text stands alone)."""
    for batch in batches:
        if not batch.num_rows:
            continue
        sizes = pc.fill_null(pc.binary_length(batch.column(column)), 0).to_numpy(zero_copy_only=False)
        bucket = np.cumsum(sizes, dtype=np.int64) // max_bytes
        edges = [0, *(np.flatnonzero(np.diff(bucket)) + 1).tolist(), batch.num_rows]
        for a, b in zip(edges, edges[1:], strict=False):
            yield batch.slice(a, b - a)


def crc(data: bytes) -> int:
    return zlib.crc32(data) & 0xFFFFFFFF


def shared_dir(spark, name: str) -> str:
    """A new folder under spark.checkpoint.dir; where that is unset (tests), one under the warehouse."""
    sc = spark.sparkContext
    root = spark.conf.get("spark.checkpoint.dir", None) or sc.getConf().get("spark.checkpoint.dir", None)
    if not root:
        root = spark.conf.get("spark.sql.warehouse.dir").rstrip("/") + "/_operator_tables"
    return f"{root.rstrip('/')}/{name}-{uuid.uuid4().hex}"


def stored(df, name: str, **options):
    """The frame written as Parquet in the shared folder and read again: cuts the lineage for good."""
    spark = df.sparkSession
    path = shared_dir(spark, name)
    writer = df.write
    for k, v in options.items():
        writer = writer.option(k, v)
    writer.parquet(path)
    return spark.read.schema(df.schema).parquet(path)
