"""Byte-level BPE by dynamic programming over prefixes.

For each prefix of a byte string exactly one token can end its encoding. ``PrefixEncoder``
stores that token for every prefix: the encoding of the whole is read off backwards, an append
only adds entries, and an edit recomputes entries from the edited byte on, until a run of them
as long as the longest token agrees with the old ones.

A token may follow another one if the two, joined, are encoded as just these two; whether
they are is found from the order of merges alone.

Texts are first cut by the tokenizer's pattern. The cut is done for a whole batch of texts at
once on arrays of character classes, and distinct pieces are remembered within a task, in a
cache of bounded size. Unpacked vocabulary and cache go at the task's end.

Defined results: a null text is an empty one and gives no ids; text of any length is encoded
whole; each row is encoded on its own, so repeats give equal rows; other columns pass through
``encode_documents(..., keep=...)`` only when asked for.
"""

from __future__ import annotations

import base64
import hashlib
import pickle
from itertools import chain, islice

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import free_memory

#: Characters of Unicode's White_Space property (fixed values of the pattern's ``\s``).
WHITE_SPACE = [*range(9, 14), 32, 0x85, 0xA0, 0x1680, *range(0x2000, 0x200B), 0x2028, 0x2029, 0x202F, 0x205F, 0x3000]
#: The pattern's short endings after an apostrophe (fixed values).
ENDINGS = ("s", "t", "re", "ve", "m", "ll", "d")
SPACE, LETTER, NUMBER, OTHER = 0, 1, 2, 3
#: Pieces and pairs remembered within a task, whatever it reads: about 90 MB and 30 MB at most.
CACHE_PIECES, CACHED_BYTES, KNOWN_PAIRS = 400_000, 64, 300_000


PAIR = 20  # two ids in one integer key


class Vocabulary:
    """Tokens by id, ids by token, and how each token is merged from two others."""

    def __init__(self, ranks: dict[bytes, int]):
        self.ids = ranks
        self.tokens = {i: t for t, i in ranks.items()}
        self.longest = max(map(len, ranks), default=1)
        top = max(self.tokens, default=0) + 1
        if top >> PAIR:
            raise ValueError("too many tokens")
        self.left, self.right = [-1] * top, [-1] * top  # the halves of a merged token
        self.joined: dict[int, int] = {}  # every two tokens that make a third one
        # Every suffix of a token that merging can produce: that token's id, or -1 for a mere suffix.
        self.ending: dict[bytes, int] = {}
        for token, i in sorted(ranks.items(), key=lambda x: x[1]):
            for cut in range(1, len(token)):
                a, b = ranks.get(token[:cut]), ranks.get(token[cut:])
                if a is not None and b is not None:
                    self.joined[a << PAIR | b] = i
            parts = self._merge(token, below=i)
            if len(parts) == 2:
                self.left[i], self.right[i] = parts
            if len(parts) <= 2:
                self.ending[token] = i
                for cut in range(1, len(token)):
                    self.ending.setdefault(token[cut:], -1)
        self.follows: dict[int, bool] = {}

    @classmethod
    def from_file(cls, path: str) -> "Vocabulary":
        with open(path, "rb") as f:
            return cls({base64.b64decode(a): int(b) for a, b in (line.split() for line in f if line.strip())})

    def _merge(self, token: bytes, below: int) -> list[int]:
        """Ids left after all merges of rank under ``below``, by plain repeated merging."""
        parts = [token[i : i + 1] for i in range(len(token))]
        while len(parts) > 1:
            best, at = below, -1
            for i in range(len(parts) - 1):
                r = self.ids.get(parts[i] + parts[i + 1], below)
                if r < best:
                    best, at = r, i
            if at < 0:
                break
            parts[at : at + 2] = [parts[at] + parts[at + 1]]
        return [self.ids[p] for p in parts]

    def may_follow(self, left: int, right: int) -> bool:
        """Whether ``left`` then ``right`` is how their joined bytes are encoded.

        Undo the later of the two merges at the border until single bytes stand there. At each
        step the pair at the border must not have a merge that comes before the one undone."""
        first_half, second_half, joined = self.left, self.right, self.joined
        undone = 1 << PAIR
        while True:
            if joined.get(left << PAIR | right, undone) < undone:
                return False
            a, b = second_half[left], first_half[right]
            # Of equal merges the left one is done first, so the right one is undone first.
            if b < 0 or (a >= 0 and left > right):
                if a < 0:
                    return True
                undone, left = left, a
            else:
                undone, right = right + 1, b


class PrefixEncoder:
    """The last token of every prefix of a byte string."""

    def __init__(self, vocabulary: Vocabulary, data: bytes = b""):
        self.vocabulary, self.data, self.last = vocabulary, b"", []
        self.append(data)

    def _extend(self, upto: int) -> None:
        v, data, last = self.vocabulary, self.data, self.last
        get, known = v.ending.get, v.follows
        for end in range(len(last) + 1, upto + 1):
            for start in range(end - 1, -1, -1):
                token = get(data[start:end])
                if token is None:
                    raise ValueError("a byte has no token in this vocabulary")
                if token < 0:
                    continue
                if start:
                    pair = last[start - 1] << PAIR | token
                    fits = known.get(pair)
                    if fits is None:
                        if len(known) > KNOWN_PAIRS:
                            known.clear()
                        fits = known[pair] = v.may_follow(last[start - 1], token)
                    if not fits:
                        continue
                last.append(token)
                break

    def append(self, more: bytes) -> None:
        self.data += more
        self._extend(len(self.data))

    def edit(self, at: int, removed: int, added: bytes) -> int:
        """Replace ``removed`` bytes at ``at`` by ``added``; the number of entries recomputed."""
        old, shift = self.last, len(added) - removed
        self.data = self.data[:at] + added + self.data[at + removed :]
        self.last = old[:at]
        agreed = 0
        for end in range(at + 1, len(self.data) + 1):
            self._extend(end)
            before = end - shift - 1
            same = end > at + len(added) and 0 <= before < len(old) and old[before] == self.last[-1]
            agreed = agreed + 1 if same else 0
            if agreed >= self.vocabulary.longest:
                self.last += old[before + 1 :]
                return end - at
        return len(self.data) - at

    def ids(self) -> list[int]:
        out, end = [], len(self.data)
        while end:
            out.append(self.last[end - 1])
            end -= len(self.vocabulary.tokens[out[-1]])
        return out[::-1]


def encode_piece(vocabulary: Vocabulary, piece: bytes) -> tuple[int, ...]:
    """A piece that is a token as it stands is that token; others go by prefixes."""
    whole = vocabulary.ids.get(piece)
    return (whole,) if whole is not None else tuple(PrefixEncoder(vocabulary, piece).ids())


def character_classes() -> np.ndarray:
    import regex

    kind = np.full(0x110000, OTHER, np.uint8)
    every = "".join(chr(i) if not 0xD800 <= i < 0xE000 else " " for i in range(0x110000))
    for pattern, value in ((r"\p{L}+", LETTER), (r"\p{N}+", NUMBER)):
        for m in regex.finditer(pattern, every):
            kind[m.start() : m.end()] = value
    kind[WHITE_SPACE] = SPACE
    return kind


def cut_points(chars: np.ndarray, kind: np.ndarray) -> np.ndarray:
    """Starts of the pattern's matches in a text given as code points.

    A match is a run of one class, with these exceptions: the last of a run of white space
    joins what follows if it is a blank, and else stands alone; an apostrophe that begins a
    match takes a short ending with it, which cuts the letters behind the ending off."""
    n = len(chars)
    if not n:
        return np.empty(0, np.int64)
    cls = kind[chars]
    starts = np.ones(n, bool)
    starts[1:] = cls[1:] != cls[:-1]
    white = cls == SPACE
    tail = np.zeros(n, bool)  # the last white space before something else
    tail[:-1] = white[:-1] & ~white[1:]
    starts |= tail
    glued = np.zeros(n, bool)
    glued[1:] = tail[:-1] & (chars[:-1] == 32)
    starts[glued] = False
    for p in np.flatnonzero((chars == 39) & starts):  # an apostrophe with a blank before it isn't a start
        if p + 1 >= n or cls[p + 1] != LETTER:
            continue
        two = "".join(map(chr, chars[p + 1 : p + 3]))
        size = next((len(e) for e in ENDINGS if two.startswith(e)), 0)
        if size:
            starts[p + 1] = False
            if p + 1 + size < n:
                starts[p + 1 + size] = True
    return np.flatnonzero(starts)


def tables(path: str) -> tuple[Vocabulary, np.ndarray]:
    return Vocabulary.from_file(path), character_classes()


class BatchEncoder:
    """Encodes and decodes lists of texts; holds the cache of a task."""

    def __init__(self, source: str | bytes):
        """``source`` is a rank file or its packed tables."""
        self.vocabulary, self.kind = pickle.loads(source) if isinstance(source, bytes) else tables(source)
        self.cache: dict[bytes, tuple[int, ...]] = {}
        top = max(self.vocabulary.tokens) + 1
        self.bytes_of = [self.vocabulary.tokens.get(i, b"") for i in range(top)]
        self.digits = [str(i) for i in range(top)]

    def encode(self, text: str) -> list[int]:
        raw = text.encode("utf-8")
        if len(raw) == len(text):
            chars = np.frombuffer(raw, np.uint8)
            places = None
        else:
            chars = np.frombuffer(text.encode("utf-32-le"), np.uint32)
            wide = 1 + (chars >= 0x80).astype(np.int64) + (chars >= 0x800) + (chars >= 0x10000)
            places = np.concatenate([[0], np.cumsum(wide)])
        cuts = cut_points(chars, self.kind)
        cuts = (cuts if places is None else places[cuts]).tolist()
        cuts.append(len(raw))
        pieces = [raw[a:b] for a, b in zip(cuts, cuts[1:])]
        cache = self.cache
        if len(cache) > CACHE_PIECES:  # the older half goes
            self.cache = cache = dict(islice(cache.items(), CACHE_PIECES // 2, None))
        try:
            return list(chain.from_iterable(map(cache.__getitem__, pieces)))
        except KeyError:
            pass
        for p in set(pieces).difference(cache):
            if len(p) <= CACHED_BYTES:
                cache[p] = encode_piece(self.vocabulary, p)
        return list(chain.from_iterable(cache[p] if p in cache else encode_piece(self.vocabulary, p) for p in pieces))

    def decode(self, ids: list[int]) -> bytes:
        return b"".join(map(self.bytes_of.__getitem__, ids))


def encode_documents(docs: DataFrame, vocabulary_path: str, id_col: str = "doc_id", text_col: str = "text", with_ids: bool = True) -> DataFrame:
    """``id, n_tokens, ids_sha256, decoded_sha256`` and, with ``with_ids``, ``ids``.

    ``vocabulary_path`` is a rank file that the driver can open; its tables are made there once and
    broadcast as one packed value, whose size depends on the vocabulary alone (about 5 MB for 50,000
    tokens). The digest of the decoded bytes is made from the ids alone."""
    id_type = docs.schema[id_col].dataType.simpleString()
    schema = f"`{id_col}` {id_type}, n_tokens long, ids_sha256 string, decoded_sha256 string" + ", ids array<int>" * with_ids

    packed = docs.sparkSession.sparkContext.broadcast(pickle.dumps(tables(vocabulary_path), 5))

    def run(batches):
        enc = None  # made for the task and dropped with it: a worker keeps nothing for the next stage
        try:
            for batch in batches:
                enc = enc or BatchEncoder(packed.value)
                for at in range(0, batch.num_rows, 500):
                    yield encoded(enc, batch.slice(at, 500))
        finally:
            enc = None
            free_memory()

    def encoded(enc, part):
        rows = []
        for text in part.column(1).to_pylist():
            ids = enc.encode(text or "")
            said = hashlib.sha256(",".join(map(enc.digits.__getitem__, ids)).encode()).hexdigest()
            rows.append((len(ids), said, hashlib.sha256(enc.decode(ids)).hexdigest(), np.array(ids, np.int32) if with_ids else None))
        cols = [part.column(0), pa.array([r[0] for r in rows], pa.int64()), pa.array([r[1] for r in rows], pa.string()), pa.array([r[2] for r in rows], pa.string())]
        if with_ids:
            cols.append(pa.array([r[3] for r in rows], pa.list_(pa.int32())))
        return pa.RecordBatch.from_arrays(cols, [id_col, "n_tokens", "ids_sha256", "decoded_sha256", "ids"][: len(cols)])

    return docs.select(F.col(id_col), F.col(text_col).cast("string").alias("__text")).mapInArrow(run, schema)
