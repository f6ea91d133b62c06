"""Chat formatting with typed content parts, reversible escapes and a loss mask.

A conversation is rendered turn by turn.  A turn's content is a text or a list
of typed parts (text, image, audio, document); a visitor flattens it into text
with ordered placeholders and records each attachment's reference and the
number of tokens its placeholder will be expanded to.

Control strings begin with ``<|``.  Inside texts every ``<`` followed by any
number of backslashes and ``|`` gets one backslash more, so no text can open a
control string, and the change can be undone without loss.

Defined results: a null text or content is empty; a null role is empty; a null
conversation id is a conversation of its own; rows are ordered by turn (nulls
first), then role, then text, so ties and repeated rows each stay as a turn;
an empty table gives an empty table; further columns are ignored.  Of typed
content, what is no JSON is one text, a null part nothing, a part of no known kind
its JSON as text, and a size that is no positive number the smallest there is.
"""

from __future__ import annotations

import json
import math
import re
from collections.abc import Iterator
from dataclasses import dataclass, field

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

START, ROLE_END, END = "<|im_start|>", "<|im_body|>", "<|im_end|>"
PLACEHOLDER = "<|{kind}:{ordinal}|>"

#: An attachment expands to so many tokens at most, whatever its sizes claim.
MOST_TOKENS = (1 << 31) - 1

_OPEN = re.compile(r"<(\\*)\|")
_ESCAPED = re.compile(r"<\\(\\*)\|")


def escape(text: str) -> str:
    return _OPEN.sub(r"<\\\1|", text)


def unescape(text: str) -> str:
    return _ESCAPED.sub(r"<\1|", text)


@dataclass
class Attachment:
    kind: str
    ordinal: int
    ref: str
    offset: int
    tokens: int


@dataclass
class PartVisitor:
    """Flattens parts in order; `tokens_of_*` give what a placeholder expands to."""

    patch: int = 28
    audio_tokens_per_s: float = 12.5
    tokens_per_page: int = 256
    attachments: list[Attachment] = field(default_factory=list)
    pieces: list[str] = field(default_factory=list)
    length: int = 0

    def visit(self, part) -> None:
        if isinstance(part, str):
            part = {"type": "text", "text": part}
        if part is None:
            return
        kind = (part.get("type") or "text") if isinstance(part, dict) else None
        by_kind = {"text": self.visit_text, "image": self.visit_image, "audio": self.visit_audio, "document": self.visit_document}
        by_kind.get(kind if isinstance(kind, str) else None, self.visit_unknown)(part)

    def put(self, text: str) -> None:
        self.pieces.append(text)
        self.length += len(text)

    def visit_text(self, part: dict) -> None:
        self.put(escape(_sound(part.get("text"))))

    def attach(self, kind: str, part: dict, tokens: float) -> None:
        ordinal = len(self.attachments)
        self.attachments.append(Attachment(kind, ordinal, _sound(part.get("ref")), self.length, int(max(1, min(tokens, MOST_TOKENS)))))
        self.put(PLACEHOLDER.format(kind=kind, ordinal=ordinal))

    def visit_image(self, part: dict) -> None:
        wide, high = (max(1, math.ceil(_measure(part.get(k), self.patch) / self.patch)) for k in ("width", "height"))
        self.attach("image", part, wide * high)

    def visit_audio(self, part: dict) -> None:
        self.attach("audio", part, math.ceil(_measure(part.get("seconds"), 0) * self.audio_tokens_per_s))

    def visit_document(self, part: dict) -> None:
        self.attach("document", part, max(1, int(_measure(part.get("pages"), 1))) * self.tokens_per_page)

    def visit_unknown(self, part) -> None:
        self.visit_text({"text": json.dumps(part, sort_keys=True, ensure_ascii=False)})


def _sound(value) -> str:
    """A text of any value; halves of surrogate pairs, which JSON may hold and UTF-8 may not, become question marks."""
    return "" if value is None else str(value).encode("utf-8", "replace").decode()


def _measure(value, default: float) -> float:
    """A size of an attachment; what is no positive number counts as the default."""
    try:
        number = float(value)
    except (TypeError, ValueError, OverflowError):
        return default
    return number if 0 < number < math.inf else default


def _role_out(role: str) -> str:
    return escape(role)


FORMATTED = (
    "conv_id long, piece int, formatted string, loss array<struct<start:int,end:int>>, n_turns int, "
    "attachments array<struct<kind:string,ordinal:int,ref:string,offset:int,tokens:int>>, expanded_tokens long"
)


def format_conversations(
    turns: DataFrame,
    conv_id: str = "conv_id",
    turn: str = "turn",
    role: str = "role",
    content: str = "text",
    typed: bool = False,
    trained_roles: tuple[str, ...] = ("assistant",),
    piece_chars: int = 4_000_000,
) -> DataFrame:
    """Rows of FORMATTED, the pieces of a conversation in order within one partition.

    `typed`: content is JSON, a list of parts; else plain text.  Offsets are
    code points of the row's `formatted`.  A conversation of over `piece_chars`
    goes on in further pieces that break between turns, so a task holds one
    piece and not a conversation, however long that is.
    """
    rows = turns.select(
        F.col(conv_id).cast("long").alias("conv_id"),
        F.col(turn).cast("long").alias("turn"),
        F.coalesce(F.col(role).cast("string"), F.lit("")).alias("role"),
        F.coalesce(F.col(content).cast("string"), F.lit("")).alias("content"),
    )
    rows = rows.repartition("conv_id").sortWithinPartitions("conv_id", "turn", "role", "content")
    trained = frozenset(trained_roles)

    def render(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        current: tuple | None = None
        piece = 0
        text: list[str] = []
        length = n_turns = tokens = 0
        loss: list[dict] = []
        found: list[dict] = []

        def close():
            nonlocal text, length, n_turns, tokens, loss, found
            out = (current[0], piece, "".join(text), loss, n_turns, found, tokens)
            text, length, n_turns, tokens, loss, found = [], 0, 0, 0, [], []
            return out

        for pdf in batches:
            done = []
            for cid, who, body in zip(pdf["conv_id"].astype("Int64"), pdf["role"], pdf["content"], strict=True):
                key = (None if cid is pd.NA else int(cid),)
                if current is not None and (key != current or length > piece_chars):
                    done.append(close())
                    piece = piece + 1 if key == current else 0
                current = key
                visitor = PartVisitor()
                for part in _parts(body) if typed else (body,):
                    visitor.visit(part)
                head = f"{START}{_role_out(who)}{ROLE_END}"
                flat = "".join(visitor.pieces)
                at = length + len(head)
                if who in trained:
                    loss.append({"start": at, "end": at + len(flat)})
                for a in visitor.attachments:
                    found.append({"kind": a.kind, "ordinal": a.ordinal, "ref": a.ref, "offset": at + a.offset, "tokens": a.tokens})
                    tokens += a.tokens
                for s in (head, flat, END):
                    text.append(s)
                    length += len(s)
                n_turns += 1
            if done:
                yield _frame(done)
        if current is not None:
            yield _frame([close()])

    return rows.mapInPandas(render, FORMATTED)


def _frame(rows: list[tuple]) -> pd.DataFrame:
    names = ["conv_id", "piece", "formatted", "loss", "n_turns", "attachments", "expanded_tokens"]
    out = pd.DataFrame(rows, columns=names)
    out["conv_id"] = out["conv_id"].astype("Int64")
    return out


def _parts(body: str) -> list:
    try:
        parts = json.loads(body) if body else []
    except (ValueError, RecursionError):
        return [body]
    return parts if isinstance(parts, list) else [parts]


_TURN = re.compile(re.escape(START) + r"(.*?)" + re.escape(ROLE_END) + r"(.*?)" + re.escape(END), re.S)


def parse_formatted(text: str) -> list[tuple[str, str]]:
    """The (role, text) turns of a formatted piece, escapes undone; control strings can't occur inside."""
    return [(unescape(m[1]), unescape(m[2])) for m in _TURN.finditer(text)]


DIGEST = (
    "conv_id long, n_turns long, turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long, n_attachments long, expanded_tokens long"
)


def digest_formatted(formatted: DataFrame) -> DataFrame:
    """Reads formatted pieces back, in the order `format_conversations` left them, into one row of digests per conversation."""

    def read(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        import hashlib

        current = None
        n_turns = chars = loss_chars = attached = expanded = 0
        turns = loss = None

        def close() -> tuple:
            return (*current, n_turns, turns.hexdigest(), loss_chars, loss.hexdigest(), chars, attached, expanded)

        for pdf in batches:
            done = []
            columns = (pdf[c] for c in ("piece", "formatted", "loss", "attachments", "expanded_tokens"))
            for cid, piece, text, spans, found, tokens in zip(pdf["conv_id"].astype("Int64"), *columns, strict=True):
                if piece == 0:
                    if current is not None:
                        done.append(close())
                    current = (None if cid is pd.NA else int(cid),)
                    n_turns = chars = loss_chars = attached = expanded = 0
                    turns, loss = hashlib.sha256(), hashlib.sha256()
                for who, body in parse_formatted(text):
                    turns.update(f"{who}\n{body}\n".encode())
                    n_turns += 1
                for span in spans:
                    body = unescape(text[span["start"] : span["end"]])
                    loss.update(body.encode())
                    loss_chars += len(body)
                chars += len(text)
                attached += len(found)
                expanded += tokens
            if done:
                yield _digests(done)
        if current is not None:
            yield _digests([close()])

    return formatted.select("conv_id", "piece", "formatted", "loss", "attachments", "expanded_tokens").mapInPandas(read, DIGEST)


def _digests(rows: list[tuple]) -> pd.DataFrame:
    out = pd.DataFrame(rows, columns=[c.split()[0] for c in DIGEST.split(", ")])
    out["conv_id"] = out["conv_id"].astype("Int64")
    return out
