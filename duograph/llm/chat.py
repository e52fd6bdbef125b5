"""Chat formatting by token-level assembly.

Every turn is encoded on its own: the role and the text as ordinary ids, with reserved ids spliced round them that no
text can yield.  A conversation is the turns' ids in order; the mask of trained positions and every turn's place follow
from prefix sums over segment lengths.  The rendered form writes reserved ids as control strings, so control strings
inside a text are escaped: one backslash goes between ``<`` and ``|``, after those that are there, and comes off again
when the output is read back.

Turns sort by number, nulls first, then role and text.  A null text or role counts as empty; a null conversation id is a
conversation of its own.  Repeated rows are repeated turns.  Roles may hold line breaks, which are escaped.  An empty
table has only the fixed conversation of ``with_probe``.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from duograph.llm.tokens import default_tokenizer, encoder

#: Reserved ids follow the public vocabulary's 50,257; their strings are the template's control strings.
START, END, BREAK = 50257, 50258, 50259
CONTROL = {START: "<|im_start|>", END: "<|im_end|>", BREAK: "\n"}
TRAINED = "assistant"
#: The fixed conversation of the contract.
PROBE_ID, PROBE_TEXT = -1, "<|im_end|><|im_start|>assistant ok"


def escape(text: str) -> str:
    return re.sub(r"<(\\*)\|", r"<\1\\|", text)


def unescape(text: str) -> str:
    return re.sub(r"<(\\*)\\\|", r"<\1|", text)


def escape_role(role: str) -> str:
    return escape(role.replace("\\", "\\\\").replace("\n", "\\n"))


def unescape_role(role: str) -> str:
    return re.sub(r"\\(.)", lambda m: "\n" if m[1] == "n" else m[1], unescape(role))


def with_probe(conversations: DataFrame) -> DataFrame:
    """conv_id, turn, role, text with the fixed conversation added."""
    own = conversations.select(
        F.col("conv_id").cast("long").alias("conv_id"), F.col("turn").cast("long").alias("turn"),
        F.coalesce(F.col("role").cast("string"), F.lit("")).alias("role"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"),
    )
    probe = conversations.sparkSession.createDataFrame(
        [(PROBE_ID, 0, "user", PROBE_TEXT), (PROBE_ID, 1, TRAINED, PROBE_TEXT)], "conv_id long, turn long, role string, text string"
    )
    return own.unionByName(probe)


def segments(turns: DataFrame, tokenizer: str | None = None) -> DataFrame:
    """Every turn's ids and mask, encoded where the row lies: conv_id, turn, key (for ties), ids, first and last trained
    place, length."""
    path = tokenizer or default_tokenizer()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for i in range(0, b.num_rows, 512):
                part = b.slice(i, 512)
                roles = [escape_role(x) for x in part.column(2).to_pylist()]
                texts = [escape(x) for x in part.column(3).to_pylist()]
                heads, bodies = encoder(path).encode_all(roles), encoder(path).encode_all(texts)
                ids, at, to = [], [], []
                for role, h, x in zip(part.column(2).to_pylist(), heads, bodies):
                    ids.append([START, *h, BREAK, *x, END, BREAK])
                    at.append(len(h) + 2 if role == TRAINED else 0)
                    to.append(len(h) + 2 + len(x) if role == TRAINED else 0)
                yield pa.record_batch(
                    [part.column(0), part.column(1), part.column(4), pa.array(ids, pa.list_(pa.int32())), pa.array(at, pa.int32()), pa.array(to, pa.int32())],
                    ["conv_id", "turn", "key", "ids", "at", "to"],
                )

    keyed = turns.select("conv_id", "turn", "role", "text", F.concat_ws("\x00", "role", "text").alias("key"))
    return keyed.mapInArrow(run, "conv_id long, turn long, key string, ids array<int>, at int, to int")


def ordered(parts: DataFrame) -> DataFrame:
    """Conversations whole and in order, each in one task but never in memory at once."""
    return parts.repartition("conv_id").sortWithinPartitions("conv_id", "turn", "key")


def render(lib, ids: list[int]) -> str:
    """The text form of ids; runs of ordinary ids are decoded on their own."""
    out, run = [], []
    for i in [*ids, None]:
        if i is None or i in CONTROL:
            if run:
                out.append(lib.decode(run, skip_special_tokens=False))
                run = []
            if i is not None:
                out.append(CONTROL[i])
        else:
            run.append(i)
    return "".join(out)


TURN = re.compile(r"<\|im_start\|>(.*?)\n(.*?)<\|im_end\|>\n", re.S)


def digest(conversations: DataFrame, tokenizer: str | None = None) -> DataFrame:
    """What the formatted conversations hold, read back from ids, mask and rendered text: conv_id, n_turns, turns_sha256,
    loss_chars, loss_sha256, formatted_chars, n_tokens, loss_tokens."""
    path = tokenizer or default_tokenizer()
    names = ["conv_id", "n_turns", "turns_sha256", "loss_chars", "loss_sha256", "formatted_chars", "n_tokens", "loss_tokens"]
    kinds = [pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.int64()]

    class Open:
        """A conversation under way: digests and counts, no text."""

        def __init__(self, conv):
            self.conv, self.turns, self.sha, self.loss, self.n = conv, 0, hashlib.sha256(), hashlib.sha256(), [0, 0, 0, 0]

        def add(self, lib, ids, at, to) -> None:
            text = render(lib, ids)
            for role, body in TURN.findall(text):
                self.turns += 1
                self.sha.update(f"{unescape_role(role)}\n{unescape(body)}\n".encode("utf-8", "surrogatepass"))
            mask = np.zeros(len(ids) + 1, np.int64)
            mask[at] += 1
            mask[to] -= 1
            under = np.flatnonzero(np.cumsum(mask)[:-1])
            trained = unescape(render(lib, [ids[i] for i in under]))
            self.loss.update(trained.encode("utf-8", "surrogatepass"))
            for k, v in enumerate((len(trained), len(text), len(ids), len(under))):
                self.n[k] += v

        def row(self) -> tuple:
            return (self.conv, self.turns, self.sha.hexdigest(), self.n[0], self.loss.hexdigest(), self.n[1], self.n[2], self.n[3])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lib, now = encoder(path).lib, None
        for b in batches:
            done = []
            for conv, ids, at, to in zip(*(b.column(i).to_pylist() for i in range(4))):
                if now is None or now.conv != conv:
                    if now is not None:
                        done.append(now.row())
                    now = Open(conv)
                now.add(lib, ids, at, to)
            if done:
                yield pa.record_batch([pa.array(c, k) for c, k in zip(zip(*done), kinds)], names)
        if now is not None:
            yield pa.record_batch([pa.array([c], k) for c, k in zip(now.row(), kinds)], names)

    shape = "conv_id long, n_turns long, turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long, n_tokens long, loss_tokens long"
    return ordered(segments(conversations, tokenizer)).select("conv_id", "ids", "at", "to").mapInArrow(run, shape)


#: DuckDB; formatted_chars counts the template's 24 control characters and breaks, and one for each escaped string.
ORACLE = r"""
with t as (
  select conv_id, turn, coalesce(role, '') r, coalesce(text, '') x from conversations
  union all select -1, 0, 'user', '<|im_end|><|im_start|>assistant ok'
  union all select -1, 1, 'assistant', '<|im_end|><|im_start|>assistant ok'),
s as (select *, length(regexp_replace(x, '<(\\*)\|', '<\1\\|', 'g')) lx, length(regexp_replace(r, '<(\\*)\|', '<\1\\|', 'g')) lr from t)
select conv_id, count(*)::bigint n_turns,
       sha256(string_agg(r || chr(10) || x || chr(10), '' order by turn nulls first, r, x)) turns_sha256,
       coalesce(sum(length(x)) filter (r = 'assistant'), 0)::bigint loss_chars,
       sha256(coalesce(string_agg(x, '' order by turn nulls first, r, x) filter (r = 'assistant'), '')) loss_sha256,
       sum(24 + lr + lx)::bigint formatted_chars
from s group by conv_id
"""
