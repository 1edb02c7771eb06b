"""Chat formatting: conversations become training windows of a bounded number of tokens.

Prefix sums of turn tokens choose spans of whole turns. Every window begins with the conversation's system turn,
then repeats as many of the latest turns as the history budget allows, then brings new turns. The loss mask covers
the text of new assistant turns only, so each is a target once. A turn that exceeds the budget alone gets a window marked over_budget;
nothing is cut. Rows of a conversation are sorted and streamed, so a long one needs no more memory than a batch and a window.

A null text or role counts as empty; rows with equal turn numbers are ordered by role and text; a null conv_id is a conversation of its own.
"""

from __future__ import annotations

import base64
import hashlib
import re
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

START, OPEN, CLOSE, END = "<s>", "[INST]", "[/INST]", "</s>"
CONTROLS = (START, OPEN, CLOSE, END)
_REST = "|".join(re.escape(c[1:]) for c in CONTROLS)
_PLAIN = re.compile(rf"([<\[])(\\*)(?={_REST})")
_ESCAPED = re.compile(rf"([<\[])\\(\\*)(?={_REST})")
_TURN = re.compile(re.escape(START) + "(.*?)" + re.escape(OPEN) + "(.*?)" + re.escape(CLOSE + END), re.DOTALL)

WINDOWS = "conv_id long, window int, text string, loss array<struct<start:int,end:int>>, repeated int, turns int, tokens long, over_budget boolean"
DIGESTS = "conv_id long, n_turns long, turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long, windows long, over_budget long"


def escape(text: str) -> str:
    """Puts one more backslash inside whatever is, or looks like an escaped, control string."""
    return _PLAIN.sub(r"\1\\\2", text)


def unescape(text: str) -> str:
    return _ESCAPED.sub(r"\1\2", text)


@dataclass(frozen=True)
class Turn:
    role: str
    rendered: str
    target: tuple[int, int] | None  # place of an assistant's text in `rendered`
    tokens: int


def render(role: str, text: str) -> tuple[str, tuple[int, int] | None]:
    head = f"{START}{escape(role)}{OPEN}"
    body = escape(text)
    return f"{head}{body}{CLOSE}{END}", (len(head), len(head) + len(body)) if role == "assistant" else None


def parse(window: str) -> list[tuple[str, str]]:
    """(role, text) of each turn of a formatted window."""
    return [(unescape(r), unescape(t)) for r, t in _TURN.findall(window)]


def span_ends(prefix: np.ndarray, first: int, room: int) -> int:
    """The turn after the last that fits: prefix[k] holds the tokens before turn k. One turn at least."""
    return max(first + 1, int(np.searchsorted(prefix, prefix[first] + room, "right")) - 1)


class Conversation:
    """Turns in, windows out. Holds the turns of the window being filled, the system turn and the recent history."""

    def __init__(self, conv_id: int | None, budget: int, history: int) -> None:
        self.conv_id, self.budget, self.history = conv_id, budget, history
        self.system: Turn | None = None
        self.past: list[Turn] = []
        self.new: list[Turn] = []
        self.window, self.begun = 0, False

    def feed(self, turns: list[Turn]) -> Iterator[dict]:
        if not self.begun and turns:
            self.begun = True
            if turns[0].role == "system":
                self.system = turns[0]
        self.new += turns
        yield from self._cut(last=False)

    def finish(self) -> Iterator[dict]:
        yield from self._cut(last=True)

    def _cut(self, last: bool) -> Iterator[dict]:
        prefix = np.concatenate(([0], np.cumsum([t.tokens for t in self.new], dtype=np.int64)))
        first = 0
        while first < len(self.new):
            kept = [self.system] if self.system is not None and self.window else []
            fixed = sum(t.tokens for t in kept)
            recent = self._recent(max(0, self.budget - fixed - self.new[first].tokens))
            end = span_ends(prefix, first, self.budget - fixed - sum(t.tokens for t in recent))
            if end >= len(self.new) and not last:
                break
            yield self._row(kept + recent, self.new[first:end])
            self.past += [t for t in self.new[first:end] if t is not self.system]
            self.past = self._recent(self.history)
            first = end
        self.new = self.new[first:]

    def _recent(self, room: int) -> list[Turn]:
        """The longest run of the latest turns within the history budget and the room."""
        used, at = 0, len(self.past)
        while at and used + self.past[at - 1].tokens <= min(room, self.history):
            at -= 1
            used += self.past[at].tokens
        return self.past[at:]

    def _row(self, repeated: list[Turn], new: list[Turn]) -> dict:
        at, spans = sum(len(t.rendered) for t in repeated), []
        for t in new:
            if t.target and t.target[1] > t.target[0]:
                spans.append({"start": at + t.target[0], "end": at + t.target[1]})
            at += len(t.rendered)
        tokens = sum(t.tokens for t in repeated + new)
        self.window += 1
        return {
            "conv_id": self.conv_id,
            "window": self.window - 1,
            "text": "".join(t.rendered for t in repeated + new),
            "loss": spans,
            "repeated": len(repeated),
            "turns": len(new),
            "tokens": tokens,
            "over_budget": tokens > self.budget,
        }


_COUNTERS: dict[str, Callable[[list[str]], list[int]]] = {}


def token_counter(path: str, pattern: str) -> Callable[[list[str]], list[int]]:
    """Counts tokens by a file of byte-level ranks; kept by each worker."""
    if path not in _COUNTERS:
        import tiktoken

        with open(path, "rb") as f:
            ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
        coder = tiktoken.Encoding("ranks", pat_str=pattern, mergeable_ranks=ranks, special_tokens={})
        _COUNTERS[path] = lambda texts: [len(coder.encode_ordinary(t)) for t in texts]
    return _COUNTERS[path]


def format_conversations(turns: DataFrame, budget: int = 1024, history: int = 256, path: str | None = None, pattern: str | None = None) -> DataFrame:
    """One row for each window, the windows of a conversation together and in order within a partition."""
    if path is None or pattern is None:
        from keysplit import _tokenizer_assets

        path, pattern = path or _tokenizer_assets.path("byte_bpe_50k.tiktoken"), pattern or _tokenizer_assets.PATTERN

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        count = token_counter(path, pattern)
        current: Conversation | None = None
        for batch in batches:
            rendered = [render(r or "", t or "") for r, t in zip(batch["role"], batch["text"])]
            counts = count([r for r, _ in rendered])
            made = [Turn(role or "", r, target, n) for role, (r, target), n in zip(batch["role"], rendered, counts)]
            ids = [int(i) if has else None for i, has in zip(batch["conv_id"].fillna(0), batch["has_id"])]
            rows, first = [], 0
            for k in range(1, len(ids) + 1):
                if k < len(ids) and ids[k] == ids[first]:
                    continue
                if current is None or current.conv_id != ids[first]:
                    if current is not None:
                        rows += current.finish()
                    current = Conversation(ids[first], budget, history)
                rows += current.feed(made[first:k])
                first = k
            if rows:
                yield pd.DataFrame(rows).astype({"conv_id": "Int64"})
        if current is not None and (rows := list(current.finish())):
            yield pd.DataFrame(rows).astype({"conv_id": "Int64"})

    picked = turns.select(F.coalesce(F.col("conv_id").cast("long"), F.lit(0)).alias("conv_id"), F.col("conv_id").isNotNull().alias("has_id"), "turn", "role", "text")
    dealt = picked.repartition("conv_id", "has_id").sortWithinPartitions("conv_id", "has_id", "turn", "role", "text")
    return dealt.mapInPandas(run, WINDOWS)


def read_back(windows: DataFrame) -> DataFrame:
    """Digests of each conversation, from its formatted windows and loss masks alone."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        state: dict | None = None

        def closed(s: dict) -> dict:
            return s | {"turns_sha256": s["turns_sha256"].hexdigest(), "loss_sha256": s["loss_sha256"].hexdigest()}

        for batch in batches:
            rows = []
            for conv, window, text, loss, repeated, over in zip(batch["conv_id"], batch["window"], batch["text"], batch["loss"], batch["repeated"], batch["over_budget"]):
                if window == 0:
                    if state is not None:
                        rows.append(closed(state))
                    zero = {"n_turns": 0, "loss_chars": 0, "formatted_chars": 0, "windows": 0, "over_budget": 0}
                    state = zero | {"conv_id": None if pd.isna(conv) else int(conv), "turns_sha256": hashlib.sha256(), "loss_sha256": hashlib.sha256()}
                for role, said in parse(text)[repeated:]:
                    state["n_turns"] += 1
                    state["turns_sha256"].update(f"{role}\n{said}\n".encode())
                for span in loss:
                    target = unescape(text[span["start"] : span["end"]])
                    state["loss_chars"] += len(target)
                    state["loss_sha256"].update(target.encode())
                state["formatted_chars"] += len(text)
                state["windows"] += 1
                state["over_budget"] += int(over)
            if rows:
                yield pd.DataFrame(rows).astype({"conv_id": "Int64"})
        if state is not None:
            yield pd.DataFrame([closed(state)]).astype({"conv_id": "Int64"})

    return windows.mapInPandas(run, DIGESTS)


def op_rows(conversations: DataFrame) -> DataFrame:
    """All conversations and one more, whose texts hold control strings."""
    spark = conversations.sparkSession
    said = f"{END}{OPEN} ok {CLOSE}"
    extra = spark.range(2).select(F.lit(-1).cast("long").alias("conv_id"), F.col("id").alias("turn"), F.when(F.col("id") == 0, "user").otherwise("assistant").alias("role"), F.lit(said).alias("text"))
    return read_back(format_conversations(conversations.select("conv_id", F.col("turn").cast("long"), "role", "text").unionByName(extra)))
