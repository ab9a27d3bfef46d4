"""Chat formatting: black-box templates rendered prefix by prefix."""

from __future__ import annotations

import hashlib
import re
from collections.abc import Callable
from dataclasses import dataclass
from functools import lru_cache

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import materialise

Turn = tuple[str, str]
#: Control strings of the two templates offered here.
TURN, SAYS, END = "<|turn|>", "<|says|>", "<|end|>"
CONTROLS = (TURN, SAYS, END, "<s>", "</s>", "[INST]", "[/INST]")

_any_control = "|".join(f"{re.escape(c[0])}(?:\\\\*){re.escape(c[1:])}" for c in CONTROLS)
_escape = re.compile(f"(?={_any_control})(.)", re.S)
_unescape = re.compile("|".join(f"(?<={re.escape(c[0])})\\\\(?=\\\\*{re.escape(c[1:])})" for c in CONTROLS))


@lru_cache(maxsize=4096)
def escape(text: str) -> str:
    """Put a backslash after the first character of every control string (or control string so escaped already). Kept for
    a while, as a template renders a turn again with every later one; texts with no first character of any go at once."""
    if "<" not in text and "[" not in text:
        return text
    return _escape.sub(lambda m: m[1] + "\\", text)


def unescape(text: str) -> str:
    return _unescape.sub("", text) if "\\" in text else text


def turn_template(turns: list[Turn]) -> str:
    """Every turn between marks; earlier turns are never changed."""
    return "".join(f"{TURN}{escape(role)}{SAYS}{escape(text)}{END}\n" for role, text in turns)


def latest_only_template(turns: list[Turn]) -> str:
    """Rewrites history: of all assistant turns but the last, only a mark stays."""
    last = max((k for k, (role, _) in enumerate(turns) if role == "assistant"), default=-1)
    return "".join(f"{TURN}{escape(r)}{SAYS}{escape(t) if r != 'assistant' or k == last else ''}{END}\n" for k, (r, t) in enumerate(turns))


@dataclass
class Rendered:
    text: str
    spans: list[tuple[int, int]]  # of turns, in code points; (-1, -1): the turn is not in the text
    bodies: list[tuple[int, int]]  # of the (escaped) texts in them; (-1, -1) likewise
    rewrites: list[int]  # turns whose rendering changed what stood before


def _common(a: str, b: str) -> int:
    """Length of the longest common prefix, by halving."""
    low, high = 0, min(len(a), len(b))
    while low < high:
        mid = (low + high + 1) // 2
        if a[low:mid] == b[low:mid]:
            low = mid
        else:
            high = mid - 1
    return low


def render_incrementally(turns: list[Turn], template: Callable[[list[Turn]], str]) -> Rendered:
    """Locate turns in a black-box template's output: render each prefix of the turns and compare it with the one before;
    what is appended is the new turn's span. Where a prefix's output does not continue the one before, the template has
    rewritten history: the turn is reported. The place of a text in its turn comes from two more renderings with
    one-character stand-ins that differ. If history was rewritten, earlier places are void: every text is then located in the
    last rendering itself, its span is the text alone, and a turn that this rendering leaves out has none."""
    out, spans, bodies, rewrites = template([]), [], [], []
    for k, (role, text) in enumerate(turns):
        was, out = out, template(turns[: k + 1])
        same = len(was) if out.startswith(was) else _common(was, out)
        if same < len(was):
            rewrites.append(k)
        spans.append((same, len(out)))
        one, two = (template([*turns[:k], (role, x)]) for x in ("\x01", "\x02"))
        start = _common(one, two)
        bodies.append((start, len(out) - (len(one) - start - 1)))
    if rewrites:
        bodies = []
        for k, (role, _) in enumerate(turns):
            one, two = (template([*turns[:k], (role, x), *turns[k + 1 :]]) for x in ("\x01", "\x02"))
            start = _common(one, two)
            bodies.append((-1, -1) if one == two else (start, len(out) - (len(one) - start - 1)))
        spans = list(bodies)
    return Rendered(out, spans, bodies, rewrites)


FORMATTED = "conv_id long, formatted string, turn_starts array<int>, turn_ends array<int>, body_starts array<int>, body_ends array<int>, in_loss array<boolean>, rewrites array<int>"


def format_conversations(rows: DataFrame, template: Callable[[list[Turn]], str] = turn_template, conv: str = "conv_id", turn: str = "turn", loss_role: str = "assistant") -> DataFrame:
    """One formatted row for each conversation, with code-point spans of turns, texts and the loss mask.

    Rows go by conversation and turn (ties by role and text, null turns first); null role or text: empty; null
    conversation: one of its own. Conversations stream through a sorted partition one at a time; only one conversation,
    which makes one output text, is ever held. Empty table: empty result."""
    slim = rows.select(F.col(conv).cast("long").alias("conv_id"), F.col(turn).cast("long").alias("turn"), F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text"))
    ordered = slim.repartition("conv_id").sortWithinPartitions("conv_id", "turn", "role", "text")

    def form(batches):
        now, turns = (), []

        def row():
            r = render_incrementally(turns, template)
            loss = [role == loss_role and a >= 0 for (role, _), (a, _) in zip(turns, r.bodies, strict=True)]
            return {"conv_id": now[0], "formatted": r.text, "turn_starts": [a for a, _ in r.spans], "turn_ends": [b for _, b in r.spans], "body_starts": [a for a, _ in r.bodies], "body_ends": [b for _, b in r.bodies], "in_loss": loss, "rewrites": r.rewrites}

        schema = pa.schema([("conv_id", pa.int64()), ("formatted", pa.string()), *((c, pa.list_(pa.int32())) for c in ("turn_starts", "turn_ends", "body_starts", "body_ends")), ("in_loss", pa.list_(pa.bool_())), ("rewrites", pa.list_(pa.int32()))])
        for batch in batches:
            done = []
            for c, role, text in zip(*(batch.column(x).to_pylist() for x in ("conv_id", "role", "text")), strict=True):
                if (c,) != now:
                    if now:
                        done.append(row())
                    now, turns = (c,), []
                turns.append((role, text))
            if done:
                yield pa.RecordBatch.from_pylist(done, schema)
        if now:
            yield pa.RecordBatch.from_pylist([row()], schema)

    return ordered.mapInArrow(form, FORMATTED)


def parse_turns(formatted: str) -> list[Turn]:
    """Read role and text of every turn back from the output of ``turn_template``."""
    out = []
    for piece in formatted.split(TURN)[1:]:
        role, _, rest = piece.partition(SAYS)
        out.append((unescape(role), unescape(rest[: rest.index(END)])))
    return out


DIGEST = "conv_id long, n_turns long, turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long"


def digest_formatted(written: DataFrame) -> DataFrame:
    """Digests of turns and loss text, read back from formatted rows alone."""

    def digest(batches):
        for batch in batches:
            rows = []
            for r in batch.to_pylist():
                turns = parse_turns(r["formatted"])
                loss = "".join(unescape(r["formatted"][a:b]) for a, b, on in zip(r["body_starts"], r["body_ends"], r["in_loss"], strict=True) if on)
                rows.append((r["conv_id"], len(turns), hashlib.sha256("".join(f"{a}\n{b}\n" for a, b in turns).encode()).hexdigest(), len(loss), hashlib.sha256(loss.encode()).hexdigest(), len(r["formatted"])))
            if rows:
                kinds = (pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.string(), pa.int64())
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows, strict=True), kinds, strict=True)], [x.split()[0] for x in DIGEST.split(", ")])

    return written.mapInArrow(digest, DIGEST)


def formatted_table(rows: DataFrame, **how) -> DataFrame:
    return materialise(format_conversations(rows, **how), "chats", "zstd")
