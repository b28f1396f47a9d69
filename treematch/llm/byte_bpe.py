"""Byte-level BPE by prefix dynamic programming.

For every prefix of a byte string there is exactly one token that can come last in the prefix's own encoding.  It is
the token t ending there for which (last token of the prefix before t, t) would not be re-merged across their border.
``last[i]`` stores that token for the prefix of i bytes, so an encoding is read off backwards, appending bytes only
extends the array, and after an edit the array is recomputed from the edit until it agrees with the old one for as many
consecutive places as the longest token has bytes, from where on it must stay equal.

Texts are first cut by the pre-token pattern; each match is encoded on its own, as the merge procedure of the public
tokenizer libraries does.  Encodings of short pre-tokens are kept in a table of two bounded generations per worker
process, so frequent ones outlive the turn of a generation.

The round trip of ``digests`` is one pass: each text is encoded, decoded and hashed before the next one is looked at, so
a task holds one batch of texts and the ids of one text.  The decoder alone needs the list of tokens and nothing else.

Cases: null text counts as empty and has no tokens; lone surrogates cannot occur in Spark strings; control-token
strings in a text are ordinary text; repeated rows each get their row; an empty table gives no rows.
"""

from __future__ import annotations

import base64
import functools
import hashlib
import re
import unicodedata
from itertools import chain

import ahocorasick
import numpy as np
from treematch import _tokenizer_assets
import pyarrow as pa
import regex
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.functions import arrow_udf

KEEP, KEEP_LENGTH = 80_000, 64


def read_ranks(path: str) -> dict[bytes, int]:
    with open(path, "rb") as f:
        return {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}


class Vocabulary:
    """Ranks, their last merges, and the memoised border test.  A pair of tokens is one number, ``a << 32 | b``."""

    def __init__(self, ranks: dict[bytes, int]):
        self.ranks = ranks
        self.size = max(ranks.values(), default=-1) + 1
        self.token = [b""] * self.size
        for b, r in ranks.items():
            self.token[r] = b
        self.lengths = list(map(len, self.token))
        self.longest = max(map(len, ranks), default=1)
        self.joined: dict[int, int] = {}
        for b, r in ranks.items():
            for cut in range(1, len(b)):
                left, right = ranks.get(b[:cut]), ranks.get(b[cut:])
                if left is not None and right is not None:
                    self.joined[left << 32 | right] = r
        self.left, self.right = [-1] * self.size, [-1] * self.size
        self._after: list[dict[int, bool]] = [{} for _ in self.token]
        self._learned: list[dict[int, bool]] = []
        self._known = 0
        self.finder = ahocorasick.Automaton()
        for r, b in enumerate(self.token):
            if b in ranks:
                self.finder.add_word(b.decode("latin-1"), (r, len(b), self._after[r]))
        self.finder.make_automaton()
        for b, r in sorted(ranks.items(), key=lambda x: len(x[0])):
            if len(b) > 1:
                self.left[r], self.right[r] = self._last_merge(b, r)

    def _last_merge(self, b: bytes, r: int) -> tuple[int, int]:
        """The border of the last merge that makes the token: the only one whose sides stay apart without it."""
        for cut in range(1, len(b)):
            left, right = self.ranks.get(b[:cut]), self.ranks.get(b[cut:])
            if left is not None and right is not None and left < r and right < r and self._apart(left, right, r):
                return left, right
        raise ValueError(f"token {r} cannot be merged from smaller ones")

    def _apart(self, a: int, b: int, limit: int) -> bool:
        """Whether the merges of ranks under ``limit`` never join anything across the border of a and b.

        Undo the later of the two sides' last merges until both sides at the border are single bytes; at each step
        the pair at the border must not be a token that would have been merged before the merge just undone.
        """
        joined, left, right = self.joined, self.left, self.right
        while True:
            whole = joined.get(a << 32 | b)
            if whole is not None and whole < limit:
                return False
            into_a, into_b = right[a], left[b]
            if into_b < 0 or (into_a >= 0 and a > b):
                if into_a < 0:
                    return True
                limit, a = a, into_a
            else:
                limit, b = b + 1, into_b

    def last_tokens(self, data: bytes) -> list[int]:
        """The last token of every prefix: one pass over all tokens found in ``data``, which arrive by their end, the
        longest first; the first that may follow the last token before it is the only one."""
        last = self._ends(data)
        return [-1, *last[:-1]]

    def _ends(self, data: bytes) -> list[int]:
        """The last token of every prefix by the place of its last byte, and behind them -1 for the empty prefix, which is
        also what place -1 reads.  Every token comes with its own table of the tokens that it may follow."""
        last = [-1] * (len(data) + 1)
        for at, (t, length, after) in self.finder.iter(data.decode("latin-1")):
            if last[at] < 0:
                before = last[at - length]
                free = after.get(before)
                if free is None:
                    free = self._learn(before, t, after)
                if free:
                    last[at] = t
        return last

    def _learn(self, a: int, b: int, after: dict[int, bool]) -> bool:
        if self._known >= 120_000:
            for x in self._learned:
                x.clear()
            self._learned, self._known = [], 0
        if not after:
            self._learned.append(after)
        self._known += 1
        free = after[a] = a < 0 or self._apart(a, b, self.size)
        return free

    def clear(self, a: int, b: int) -> bool:
        """Whether token b may follow token a in an encoding."""
        free = self._after[b].get(a)
        return self._learn(a, b, self._after[b]) if free is None else free


class PrefixTable:
    """The last tokens of all prefixes of a growing or edited byte string."""

    def __init__(self, vocabulary: Vocabulary, data: bytes = b""):
        self.vocabulary, self.data, self.last = vocabulary, data, vocabulary.last_tokens(data)

    def _place(self, data: bytes, last: list[int], end: int) -> int:
        """The last token of data[:end], given those of all shorter prefixes; longer tokens are tried first."""
        v = self.vocabulary
        get, token = v.ranks.get, v.token
        for start in range(max(0, end - v.longest), end):
            t = get(data[start:end])
            if t is not None and (start == 0 or v.clear(last[start], t)):
                return t
        raise ValueError("a byte is not in the vocabulary")

    def append(self, more: bytes) -> None:
        self.data += more
        for end in range(len(self.last), len(self.data) + 1):
            self.last.append(self._place(self.data, self.last, end))

    def replace(self, start: int, stop: int, new: bytes) -> int:
        """Put ``new`` in place of data[start:stop]; returns how many places were computed."""
        old, shift = self.last, len(new) - (stop - start)
        data = self.data[:start] + new + self.data[stop:]
        last, done, same = old[: start + 1], 0, 0
        for end in range(start + 1, len(data) + 1):
            last.append(self._place(data, last, end))
            done += 1
            was = end - shift
            same = same + 1 if was > stop and last[end] == old[was] else 0
            if same >= self.vocabulary.longest:
                last.extend(old[was + 1 :])
                break
        self.data, self.last = data, last
        return done

    def tokens(self) -> list[int]:
        out, end = [], len(self.data)
        while end:
            out.append(self.last[end])
            end -= len(self.vocabulary.token[out[-1]])
        return out[::-1]


class Pieces(dict):
    """Token ids by pre-token, filled on first sight; pre-tokens over ``KEEP_LENGTH`` bytes are not stored.  A full table
    becomes the elder generation, from which entries come back when they are met again."""

    def __init__(self, vocabulary: Vocabulary):
        self.vocabulary, self.elder = vocabulary, {}

    def __missing__(self, text: str) -> tuple[int, ...]:
        found = self.elder.get(text)
        if found is not None:
            self._keep(text, found)
            return found
        v = self.vocabulary
        data = text.encode("utf-8", "surrogatepass")
        whole = v.ranks.get(data)
        if whole is not None:
            found = (whole,)
        else:
            last, lengths, out, at = v._ends(data), v.lengths, [], len(data) - 1
            while at >= 0:
                t = last[at]
                out.append(t)
                at -= lengths[t]
            out.reverse()
            found = tuple(out)
        if len(data) <= KEEP_LENGTH:
            self._keep(text, found)
        return found

    def _keep(self, text: str, found: tuple[int, ...]) -> None:
        if len(self) >= KEEP:
            self.elder = dict(self)
            self.clear()
        self[text] = found


def _narrow(pattern: str):
    """The pattern for the standard library's faster matcher, where all characters lie below ``_NARROW``: its classes of
    letters, numbers and spaces are written out.  None if the pattern uses any other class."""
    spaces = "".join(c for c in map(chr, range(_NARROW)) if regex.match(r"\s", c))
    sets = {"p{L}": "", "p{N}": "", "s": spaces}
    for c in map(chr, range(_NARROW)):
        kind = unicodedata.category(c)[0]
        if kind in "LN":
            sets[f"p{{{kind}}}"] += c
    written = {k: "".join(map(re.escape, v)) for k, v in sets.items()}
    out = pattern.replace(r"\s+(?!\S)", f"[{written['s']}]+(?![^{written['s']}])").replace(r"[^\s\p{L}\p{N}]", f"[^{written['s']}{written['p{L}']}{written['p{N}']}]")
    for k in written:
        out = out.replace("\\" + k, f"[{written[k]}]")
    return None if re.search(r"\\[pPSwWdDbB]", out) else re.compile(out)


_NARROW = 0x250
_WIDE = re.compile("[^\\x00-\\u024f]")


class Codec:
    """Encodes and decodes texts with one vocabulary and one pre-token pattern."""

    def __init__(self, ranks: dict[bytes, int], pattern: str):
        self.vocabulary, self.pattern, self.narrow = Vocabulary(ranks), regex.compile(pattern), _narrow(pattern)
        self.pieces = Pieces(self.vocabulary)
        self.digits = [b"%d" % i for i in range(self.vocabulary.size)]

    def cut(self, text: str) -> list[str]:
        """The pre-tokens of a text."""
        return (self.pattern if self.narrow is None or _WIDE.search(text) else self.narrow).findall(text)

    def piece(self, text: str) -> tuple[int, ...]:
        return self.pieces[text]

    def encode(self, text: str | None) -> list[int]:
        return list(chain.from_iterable(map(self.pieces.__getitem__, self.cut(text)))) if text else []

    def decode(self, ids) -> bytes:
        return b"".join(map(self.vocabulary.token.__getitem__, ids))


class EditableText:
    """A text with its pre-tokens' prefix tables; appends and edits re-cut and re-encode only near the change.

    A pre-token is settled when it ends ``REACH`` characters before the change, because the pattern looks at most that
    far past the end of a match; behind the change, pre-tokens are taken over from where a border falls together with
    an old one.
    """

    REACH = 3

    def __init__(self, codec: Codec, text: str = ""):
        self.codec, self.text = codec, text
        self.pieces = [(m.start(), m.end(), codec.piece(m.group())) for m in codec.pattern.finditer(text)]

    def append(self, more: str) -> None:
        self.replace(len(self.text), len(self.text), more)

    def replace(self, start: int, stop: int, new: str) -> int:
        """Returns how many pre-tokens were encoded anew."""
        text, shift = self.text[:start] + new + self.text[stop:], len(new) - (stop - start)
        keep = [p for p in self.pieces if p[1] + self.REACH <= start]
        at = keep[-1][1] if keep else 0
        old = {p[0] + shift: i for i, p in enumerate(self.pieces) if p[0] >= stop}
        fresh, tail = [], []
        for m in self.codec.pattern.finditer(text, at):
            if m.start() in old:
                tail = [(a + shift, b + shift, ids) for a, b, ids in self.pieces[old[m.start()] :]]
                break
            fresh.append((m.start(), m.end(), self.codec.piece(m.group())))
        self.text, self.pieces = text, keep + fresh + tail
        return len(fresh)

    def tokens(self) -> list[int]:
        return [t for p in self.pieces for t in p[2]]


@functools.lru_cache(maxsize=4)
def codec(path: str, pattern: str) -> Codec:
    """One codec per worker process and vocabulary."""
    return Codec(read_ranks(path), pattern)


def _encoder(path: str, pattern: str):
    def run(text: pa.Array) -> pa.Array:
        c, offsets, parts, total = codec(path, pattern), [0], [], 0
        for x in text:
            ids = c.encode(x.as_py())
            total += len(ids)
            offsets.append(total)
            parts.append(np.array(ids, np.int32))
        flat = np.concatenate(parts) if parts else np.array([], np.int32)
        return pa.ListArray.from_arrays(pa.array(offsets, pa.int32()), pa.array(flat))

    return run


@functools.lru_cache(maxsize=4)
def tokens_of(path: str) -> list[bytes]:
    """The bytes of every id: all that decoding needs."""
    ranks = read_ranks(path)
    out = [b""] * (max(ranks.values(), default=-1) + 1)
    for b, r in ranks.items():
        out[r] = b
    return out


def _decoder(path: str):
    def run(ids: pa.Array) -> pa.Array:
        token = tokens_of(path).__getitem__
        return pa.array([b"".join(map(token, np.asarray(x.values).tolist())) if x.is_valid else b"" for x in ids], pa.binary())

    return run


def _round_trip(path: str, pattern: str):
    def run(text: pa.Array) -> pa.Array:
        c, sha = codec(path, pattern), hashlib.sha256
        sizes, ids_sha, decoded_sha = [], [], []
        for x in text:
            ids = c.encode(x.as_py())
            sizes.append(len(ids))
            ids_sha.append(sha(b" ".join(map(c.digits.__getitem__, ids))).hexdigest())
            decoded_sha.append(sha(c.decode(ids)).hexdigest())
        return pa.StructArray.from_arrays([pa.array(sizes, pa.int64()), pa.array(ids_sha, pa.string()), pa.array(decoded_sha, pa.string())], ["n_tokens", "ids_sha256", "decoded_sha256"])

    return run


def vocabulary_path(name: str = "byte_bpe_50k.tiktoken") -> str:
    return _tokenizer_assets.path(name)


def encode(text: Column, path: str | None = None, pattern: str | None = None) -> Column:
    """array<int> of token ids.  Declared non-deterministic so that the optimizer never evaluates it once for every use."""
    run = arrow_udf(_encoder(str(path or vocabulary_path()), pattern or _tokenizer_assets.PATTERN), "array<int>")
    return run.asNondeterministic()(text.cast("string"))


def decode(ids: Column, path: str | None = None) -> Column:
    """binary: the bytes that the ids stand for."""
    return arrow_udf(_decoder(str(path or vocabulary_path())), "binary")(ids)


def with_tokens(docs: DataFrame, text: str = "text", column: str = "token_ids") -> DataFrame:
    return docs.withColumn(column, encode(F.col(text)))


def digests(docs: DataFrame, text: str = "text", doc_id: str = "doc_id", path: str | None = None, pattern: str | None = None) -> DataFrame:
    """doc_id, n_tokens, ids_sha256 and decoded_sha256 of a round trip."""
    run = arrow_udf(_round_trip(str(path or vocabulary_path()), pattern or _tokenizer_assets.PATTERN), "n_tokens bigint, ids_sha256 string, decoded_sha256 string")
    return docs.select(F.col(doc_id).alias("doc_id"), run(F.col(text).cast("string")).alias("r")).select("doc_id", "r.n_tokens", "r.ids_sha256", "r.decoded_sha256")
