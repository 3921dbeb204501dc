"""Chat formatting into budgeted windows.

Turns are escaped and measured in parallel, then each conversation is read once in turn order: prefix
sums of turn tokens choose turn-aligned spans of new turns within a token budget. Later windows repeat
the system turn and a limited history; only assistant texts that are new in a window lie under its
loss mask, so that each is a target once. Conversations stream through a sorted partition: what is
held at a time is one window, however long a conversation is.

Template: <|im_start|>role, line feed, text, <|im_end|>, line feed. Inside roles and texts a backslash
goes between "<" and "|" (and one more between those already apart by backslashes), which undoes
exactly; in roles, line feeds and backslashes are written \\n and \\\\ before.

Defined cases: null roles and texts are empty; a turn above the budget has a window of its own, whole;
turns with equal numbers follow role, then text; null ids and numbers sort first and form one
conversation; repeated rows are repeated turns; an empty table gives an empty result.
"""

from __future__ import annotations

import hashlib
import re
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

START, END = "<|im_start|>", "<|im_end|>"
#: Fixed value: the pattern by which the byte-level vocabularies cut texts.
PIECES = r"'(?:[sdmt]|ll|ve|re)| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"
TURN = re.compile(r"<\|im_start\|>([^\n]*)\n(.*?)<\|im_end\|>\n", re.S)
WINDOW = (
    "conv_id long, window int, first_turn long, n_repeated int, n_new int, tokens long, text string, "
    "loss_start array<int>, loss_end array<int>"
)


@dataclass(frozen=True)
class ChatParams:
    budget: int = 2048
    history: int = 256  # tokens of earlier turns that a later window repeats at most
    overhead: int = 4  # tokens of a turn's marks
    vocabulary: str | None = None  # a .tiktoken file on every node; words are counted without
    partitions: int | None = None


def escape(text: str) -> str:
    return re.sub(r"<(\\*)\|", r"<\1\\|", text)


def unescape(text: str) -> str:
    return re.sub(r"<(\\*)\\\|", r"<\1|", text)


def escape_role(role: str) -> str:
    return escape(role.replace("\\", "\\\\").replace("\n", "\\n"))


def unescape_role(role: str) -> str:
    return re.sub(r"\\(.)", lambda m: "\n" if m[1] == "n" else m[1], unescape(role))


def counter(path: str | None):
    """Function from a text to its number of tokens."""
    if path is None:
        return lambda t: len(t.split())
    import base64

    import tiktoken

    with open(path, "rb") as f:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
    enc = tiktoken.Encoding("file", pat_str=PIECES, mergeable_ranks=ranks, special_tokens={})
    return lambda t: len(enc.encode_ordinary(t))


def measured(conv: DataFrame, params: ChatParams) -> DataFrame:
    """conv_id, turn, role, text with nulls as empty, and the turn's tokens."""
    base = conv.select(
        F.col("conv_id").cast("long"), F.col("turn").cast("long"),
        F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text"),
    )

    def run(batches):
        import pyarrow as pa

        count = counter(params.vocabulary)
        for b in batches:
            n = [count(escape(t.as_py())) + params.overhead for t in b.column("text")]
            yield b.append_column("tokens", pa.array(n, pa.int64()))

    return base.mapInArrow(run, "conv_id long, turn long, role string, text string, tokens long")


class _Conversation:
    """Cuts one conversation's turns into windows; holds the open window and the history."""

    def __init__(self, conv_id, params: ChatParams):
        self.id, self.p = conv_id, params
        self.system = None
        self.prefix, self.window, self.seen = 0, 0, 0
        self.open_at, self.first = 0, 0
        self.new: list = []
        self.repeated: list = []
        self.past: list = []

    def _fixed(self) -> int:
        held = 0 if self.system is None or self.window == 0 else self.system[2]
        return held + sum(t[2] for t in self.repeated)

    def add(self, role: str, text: str, tokens: int):
        out = None
        if self.new and self._fixed() + self.prefix + tokens - self.open_at > self.p.budget:
            out = self.close()
            self.open(tokens)
        turn = (role, text, tokens)
        if self.seen == 0 and role == "system":
            self.system = turn
        self.new.append(turn)
        self.prefix += tokens
        self.seen += 1
        return out

    def open(self, coming: int) -> None:
        """A later window: the history's last turns that fit, oldest first."""
        room = min(self.p.history, self.p.budget - coming - (self.system[2] if self.system else 0))
        self.repeated, used = [], 0
        for t in reversed(self.past):
            if used + t[2] > room:
                break
            self.repeated.insert(0, t)
            used += t[2]
        self.open_at, self.first = self.prefix, self.seen

    def close(self) -> dict:
        turns = ([self.system] if self.system and self.window else []) + self.repeated
        parts, at, starts, ends = [], 0, [], []
        n_repeated = len(turns)
        for i, (role, text, _) in enumerate(turns + self.new):
            head, body, tail = f"{START}{escape_role(role)}\n", escape(text), f"{END}\n"
            if i >= n_repeated and role == "assistant":
                starts.append(at + len(head))
                ends.append(at + len(head) + len(body))
            parts += [head, body, tail]
            at += len(head) + len(body) + len(tail)
        row = {
            "conv_id": self.id, "window": self.window, "first_turn": self.first, "n_repeated": n_repeated,
            "n_new": len(self.new), "tokens": self._fixed() + self.prefix - self.open_at, "text": "".join(parts),
            "loss_start": starts, "loss_end": ends,
        }
        past, used = [], 0
        for t in reversed(self.past + [t for t in self.new if t is not self.system]):
            if used + t[2] > self.p.history:
                break
            past.insert(0, t)
            used += t[2]
        self.past, self.new = past, []
        self.window += 1
        return row


def _flush(rows: list, schema):
    import pyarrow as pa

    return pa.RecordBatch.from_pylist(rows, schema=schema)


def format_windows(conv: DataFrame, params: ChatParams = ChatParams()) -> DataFrame:
    """One row per window, in order within a partition: text, loss spans, what is new and repeated."""
    m = measured(conv, params)
    m = m.repartition(params.partitions, "conv_id") if params.partitions else m.repartition("conv_id")
    m = m.sortWithinPartitions("conv_id", "turn", "role", "text")

    def run(batches):
        import pyarrow as pa

        schema = pa.schema(
            [("conv_id", pa.int64()), ("window", pa.int32()), ("first_turn", pa.int64()), ("n_repeated", pa.int32()),
             ("n_new", pa.int32()), ("tokens", pa.int64()), ("text", pa.string()),
             ("loss_start", pa.list_(pa.int32())), ("loss_end", pa.list_(pa.int32()))]
        )
        now, rows, size = None, [], 0
        for b in batches:
            for cid, role, text, tokens in zip(*(b.column(c) for c in ("conv_id", "role", "text", "tokens"))):
                cid = cid.as_py()
                done = []
                if now is None or now.id != cid:
                    if now is not None:
                        done.append(now.close())
                    now = _Conversation(cid, params)
                w = now.add(role.as_py(), text.as_py(), tokens.as_py())
                if w:
                    done.append(w)
                for w in done:
                    rows.append(w)
                    size += len(w["text"])
                if size > 1 << 22:
                    yield _flush(rows, schema)
                    rows, size = [], 0
        if now is not None:
            rows.append(now.close())
        if rows:
            yield _flush(rows, schema)

    return m.mapInArrow(run, WINDOW)


def read_back(windows: DataFrame) -> DataFrame:
    """Per conversation, from windows in the order of format_windows: what they hold, each turn once."""

    def run(batches):
        import pyarrow as pa

        schema = pa.schema(
            [("conv_id", pa.int64()), ("n_turns", pa.int64()), ("turns_sha256", pa.string()), ("loss_chars", pa.int64()),
             ("loss_sha256", pa.string()), ("formatted_chars", pa.int64()), ("n_windows", pa.int64())]
        )
        now, out = None, []

        def row(s):
            return {
                "conv_id": s["id"], "n_turns": s["n"], "turns_sha256": s["turns"].hexdigest(), "loss_chars": s["chars"],
                "loss_sha256": s["loss"].hexdigest(), "formatted_chars": s["formatted"], "n_windows": s["windows"],
            }

        for b in batches:
            for w in b.to_pylist():
                if now is None or w["conv_id"] != now["id"] or w["window"] == 0:
                    if now is not None:
                        out.append(row(now))
                    now = {"id": w["conv_id"], "n": 0, "turns": hashlib.sha256(), "loss": hashlib.sha256(), "chars": 0,
                           "formatted": 0, "windows": 0}
                text = w["text"]
                for i, m in enumerate(TURN.finditer(text)):
                    if i >= w["n_repeated"]:
                        now["n"] += 1
                        now["turns"].update(f"{unescape_role(m[1])}\n{unescape(m[2])}\n".encode("utf-8", "surrogatepass"))
                for a, e in zip(w["loss_start"], w["loss_end"]):
                    part = unescape(text[a:e])
                    now["chars"] += len(part)
                    now["loss"].update(part.encode("utf-8", "surrogatepass"))
                now["formatted"] += len(text)
                now["windows"] += 1
            if len(out) > 2000:
                yield _flush(out, schema)
                out = []
        if now is not None:
            out.append(row(now))
        if out:
            yield _flush(out, schema)

    return windows.mapInArrow(
        run,
        "conv_id long, n_turns long, turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long, n_windows long",
    )
