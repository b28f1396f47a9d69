"""Chat formatting with a loss mask aligned by offsets.

Template: ``<s>`` then for every turn ``[INST]role[/INST]text</s>``.  The control strings are tokens of their own.  In
roles and texts each control string is broken by the escape character after its first character, and the escape
character itself is doubled, so no control string survives inside a text and unescaping restores it exactly.

A whole conversation is rendered, encoded once with character offsets, and the sorted spans of the assistant texts are
met with the sorted token spans by binary search.  Turns arrive sorted, so a task holds one conversation at a time; one
that outgrows ``CHUNK`` characters is cut between two turns, where the control tokens already part the encoding, and
goes on in a further row of the same conversation.  Memory is bounded by the longest turn plus a chunk.

Cases: null text or role counts as empty; turns are ordered by turn, then role, then text, nulls first, so ties and
repeated rows have a defined order and each is a turn; rows with a null conv_id are one conversation; a conversation
without assistant turns has an empty mask; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import functools
import hashlib
import re

import numpy as np
from treematch import _tokenizer_assets
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

# The control strings of the template and of the vocabulary, and the escape character.
BEGIN, END, HEAD, HEAD_END, STOP = "<s>", "</s>", "[INST]", "[/INST]", "<|endoftext|>"
ESCAPE = "␛"
CONTROLS = (BEGIN, END, HEAD, HEAD_END, STOP)
CHUNK = 1 << 20

_TO_ESCAPE = re.compile("|".join(map(re.escape, (ESCAPE, *CONTROLS))))
_ESCAPED = re.compile(f"{ESCAPE}(.)", re.DOTALL)
_TURN = re.compile(re.escape(HEAD) + "(.*?)" + re.escape(HEAD_END) + "(.*?)" + re.escape(END), re.DOTALL)


def escape(text: str) -> str:
    return _TO_ESCAPE.sub(lambda m: m[0][0] + ESCAPE + m[0][1:] if m[0] != ESCAPE else ESCAPE + ESCAPE, text)


def unescape(text: str) -> str:
    return _ESCAPED.sub(r"\1", text)


def render(turns, first: bool = True) -> tuple[str, list[tuple[int, int]]]:
    """The text of ``turns`` (role, text) and the spans of the assistant texts in it."""
    parts, spans, at = [BEGIN] if first else [], [], len(BEGIN) if first else 0
    for role, text in turns:
        head, body = f"{HEAD}{escape(role)}{HEAD_END}", escape(text)
        at += len(head)
        if role == "assistant":
            spans.append((at, at + len(body)))
        at += len(body) + len(END)
        parts += (head, body, END)
    return "".join(parts), spans


def parse(formatted: str) -> list[tuple[str, str]]:
    """The turns of a rendered text."""
    return [(unescape(m[1]), unescape(m[2])) for m in _TURN.finditer(formatted)]


def mask(starts: np.ndarray, ends: np.ndarray, spans: list[tuple[int, int]]) -> np.ndarray:
    """Which tokens overlap a span; both lists are sorted, so two binary searches a span delimit its tokens."""
    out = np.zeros(len(starts), bool)
    if spans:
        a, b = np.array(spans, np.int64).T
        low, high = np.searchsorted(ends, a, side="right"), np.searchsorted(starts, b, side="left")
        for i, j in zip(low.tolist(), high.tolist()):
            out[i:j] = True
    return out


def masked_text(formatted: str, starts, ends, loss) -> str:
    """What the mask covers, read off the token offsets; tokens that share a character count it once."""
    out, at = [], -1
    for a, b in zip(starts[loss].tolist(), ends[loss].tolist()):
        out.append(formatted[max(a, at) : b])
        at = max(at, b)
    return "".join(out)


@functools.lru_cache(maxsize=2)
def tokenizer(path: str):
    from tokenizers import AddedToken, Tokenizer

    t = Tokenizer.from_file(path)
    t.add_special_tokens([AddedToken(c, special=True, normalized=False) for c in CONTROLS])
    return t


FORMATTED = pa.schema([("conv_id", pa.int64()), ("part", pa.int32()), ("last", pa.bool_()), ("n_turns", pa.int64()), ("formatted", pa.string()), ("ids", pa.list_(pa.int32())), ("starts", pa.list_(pa.int32())), ("ends", pa.list_(pa.int32())), ("loss", pa.list_(pa.bool_()))])
_FORMATTED_DDL = "conv_id bigint, part int, last boolean, n_turns bigint, formatted string, ids array<int>, starts array<int>, ends array<int>, loss array<boolean>"


def _formatter(path: str, chunk: int):
    def run(batches):
        coder = tokenizer(path)
        current, part, turns, size = None, 0, [], 0
        out, held = [], 0

        def row(last: bool):
            text, spans = render(turns, part == 0)
            code = coder.encode(text, add_special_tokens=False)
            offsets = np.array(code.offsets, np.int32).reshape(-1, 2)
            return (current[0], part, last, len(turns), text, code.ids, offsets[:, 0], offsets[:, 1], mask(offsets[:, 0], offsets[:, 1], spans))

        def batch(rows):
            return pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*rows), FORMATTED)], schema=FORMATTED)

        for b in batches:
            for conv, role, text in zip(*(b.column(i).to_pylist() for i in range(3))):
                role, text = role or "", text or ""
                if current is None or current[0] != conv or size > chunk:
                    ended = current is not None and current[0] != conv
                    if current is not None:
                        out.append(row(ended))
                        held += len(out[-1][4])
                    part = part + 1 if current is not None and not ended else 0
                    current, turns, size = (conv,), [], 0
                    if held > 1 << 21:
                        yield batch(out)
                        out, held = [], 0
                turns.append((role, text))
                size += len(role) + len(text)
        if current is not None:
            out.append(row(True))
        if out:
            yield batch(out)

    return run


def format_conversations(turns: DataFrame, path: str | None = None, chunk: int = CHUNK) -> DataFrame:
    """conv_id, part, last, n_turns, formatted, ids, starts, ends, loss; the parts of a conversation follow each other
    in one partition."""
    t = turns.select(F.col("conv_id").cast("bigint").alias("conv_id"), "turn", F.col("role").cast("string").alias("role"), F.col("text").cast("string").alias("text"))
    dealt = t.repartition("conv_id").sortWithinPartitions("conv_id", "turn", "role", "text")
    return dealt.select("conv_id", "role", "text").mapInArrow(_formatter(str(path or _tokenizer_assets.path("byte_bpe_50k.json")), chunk), _FORMATTED_DDL)


_DIGEST = pa.schema([("conv_id", pa.int64()), ("n_turns", pa.int64()), ("turns_sha256", pa.string()), ("loss_chars", pa.int64()), ("loss_sha256", pa.string()), ("formatted_chars", pa.int64()), ("n_tokens", pa.int64()), ("n_loss_tokens", pa.int64())])
_DIGEST_DDL = "conv_id bigint, n_turns bigint, turns_sha256 string, loss_chars bigint, loss_sha256 string, formatted_chars bigint, n_tokens bigint, n_loss_tokens bigint"


def _read_back(batches):
    turns = None
    for b in batches:
        rows = []
        for i in range(b.num_rows):
            if turns is None:
                turns, loss, counts = hashlib.sha256(), hashlib.sha256(), [0] * 5
            text = b.column("formatted")[i].as_py()
            starts, ends, on = (np.asarray(b.column(c)[i].values) if c != "loss" else np.asarray(b.column(c)[i].values.to_numpy(zero_copy_only=False)) for c in ("starts", "ends", "loss"))
            for role, said in parse(text):
                turns.update(f"{role}\n{said}\n".encode("utf-8", "surrogatepass"))
                counts[0] += 1
            learned = unescape(masked_text(text, starts, ends, on.astype(bool)))
            loss.update(learned.encode("utf-8", "surrogatepass"))
            counts[1:] = counts[1] + len(learned), counts[2] + len(text), counts[3] + len(starts), counts[4] + int(on.sum())
            if b.column("last")[i].as_py():
                rows.append((b.column("conv_id")[i].as_py(), counts[0], turns.hexdigest(), counts[1], loss.hexdigest(), *counts[2:]))
                turns = None
        if rows:
            yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*rows), _DIGEST)], schema=_DIGEST)


def digests(formatted: DataFrame) -> DataFrame:
    """Turns and loss text of each conversation, read back from the formatted text, the offsets and the mask."""
    return formatted.mapInArrow(_read_back, _DIGEST_DDL)
