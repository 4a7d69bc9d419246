"""Chat logs as events: conversations rebuilt by folding, then rendered and read back.

A log has rows (conv_id, turn, seq, kind, role, text). ``message`` opens a message of a turn, ``delta`` adds to
the turn's last message, ``edit`` replaces its text (and role, if given), ``regenerate`` discards the turn and
all later ones as they were so far. The log is dealt by conversation and sorted by turn and sequence; since
events name their turn, a message is complete as soon as the next one begins, so the fold and all that follows
run in bounded memory, however long a conversation is.
"""

from __future__ import annotations

import hashlib
import re

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

START, END = "<|im_start|>", "<|im_end|>"
_SPECIAL = re.compile(r"\\(.)", re.S)
PARTS = "conv_id long, message long, body string, loss_from long, loss_to long"


def escape(text: str) -> str:
    r"""A backslash is doubled and ``<|`` written ``<\|``, so that no control string remains."""
    return text.replace("\\", "\\\\").replace("<|", "<\\|")


def unescape(text: str) -> str:
    return _SPECIAL.sub(lambda m: "\n" if m[1] == "n" else m[1], text) if "\\" in text else text


def events_of(conversations: DataFrame) -> DataFrame:
    """A table of finished turns as a log: one ``message`` a row; rows of the same turn follow each other by
    role and text, null roles and texts are empty."""
    return conversations.select(F.col("conv_id").cast("long").alias("conv_id"), F.col("turn").cast("long").alias("turn"), F.lit(0).cast("long").alias("seq"), F.lit("message").alias("kind"), F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text"))


def replayed(conversations: DataFrame, loss_role: str = "assistant") -> DataFrame:
    """A table of finished turns as the log that would have led to them: every message opens with the first half of
    its text and gets the rest as a delta; a draft stands before the final text of every third one and is edited away;
    and before a message of ``loss_role`` an attempt is made and regenerated where the message is the last of its
    conversation. Sequence numbers rise over a conversation, so that a regeneration discards the attempt alone. Rows
    of the same turn follow each other by role and text; null roles and texts are empty; repeated rows are messages
    of their own; an empty table gives an empty log.
    """
    order = Window.partitionBy("conv_id").orderBy("turn", "role", "text")
    rows = events_of(conversations).withColumn("n", F.row_number().over(order)).withColumn("after", F.lead("n").over(order))
    half = F.floor(F.length("text") / 2).cast("int")
    head, rest = F.substring("text", 1, half), F.expr("substring(text, cast(floor(length(text) / 2) AS int) + 1)")
    event = lambda step, kind, text: F.struct((F.col("n") * 8 + step).cast("long").alias("seq"), F.lit(kind).alias("kind"), text.alias("text"))
    draft = F.concat(F.lit("draft: "), F.col("text"))
    plain = F.array(event(4, "message", head), event(5, "delta", rest))
    edited = F.array(event(4, "message", draft), event(5, "edit", head), event(6, "delta", rest))
    # a regeneration takes all of its turn, so it is made only where no earlier message shares the turn
    alone = F.lag("turn").over(order).isNull() | ~F.lag("turn").over(order).eqNullSafe(F.col("turn"))
    retried = F.concat(F.array(event(1, "message", draft), event(2, "delta", draft), event(3, "regenerate", F.lit(""))), plain)
    rows = rows.withColumn("alone", alone)
    events = F.when(F.col("after").isNull() & (F.col("role") == loss_role) & F.col("alone") & F.col("turn").isNotNull(), retried).when(F.col("n") % 3 == 0, edited).otherwise(plain)
    return rows.select("conv_id", "turn", "role", F.explode(events).alias("e")).select("conv_id", "turn", "e.seq", "e.kind", "role", "e.text")


def _without_discarded(log: DataFrame) -> DataFrame:
    """Drops events of turns that a later ``regenerate`` of the same or an earlier turn discards. Only the few
    regenerations are ordered and joined; the texts stay where they are."""
    resets = log.where("kind = 'regenerate'").groupBy("conv_id", "turn").agg(F.max("seq").alias("at"))
    turns = log.select("conv_id", "turn").distinct()
    upto = Window.partitionBy("conv_id").orderBy("turn").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    last = turns.join(resets, ["conv_id", "turn"], "left").withColumn("cut", F.max("at").over(upto)).where("cut is not null").select(F.col("conv_id").alias("c"), F.col("turn").alias("t"), "cut")
    gone = log.join(last, (log.conv_id == last.c) & (log.turn == last.t), "left")
    return gone.where("cut is null or seq > cut").select(*log.columns)


def render(log: DataFrame, loss_role: str = "assistant", regenerations: bool = True) -> DataFrame:
    """(conv_id, message, body, loss_from, loss_to): each final message as text between turn marks, in order
    and together within a partition; the loss span holds the escaped text of ``loss_role`` messages.

    The formatted conversation is its bodies one after another. Null ids are one conversation, null turns come
    first, null kinds are messages; a delta or edit without a message opens one. Equal (turn, seq) are ordered
    by kind, role and text. An empty log gives an empty table. ``regenerations=False`` promises that the log
    has none and saves the look for them.
    """
    cols = ["conv_id", "turn", "seq", "kind", "role", "text"]
    log = log.select(*cols)
    log = _without_discarded(log) if regenerations else log
    dealt = log.repartition("conv_id").sortWithinPartitions(*cols)

    def fold(batches):
        now, number, rows = None, 0, []

        def body(m):
            head = START + escape(m["role"]).replace("\n", "\\n") + "\n"
            text = escape(m["text"])
            span = (len(head), len(head) + len(text)) if m["role"] == loss_role else (None, None)
            return (m["conv"], m["n"], head + text + END + "\n", *span)

        for b in batches:
            for conv, turn, _, kind, role, text in zip(*(c.to_pylist() for c in b.columns), strict=True):
                if kind == "regenerate":
                    continue
                fresh = now is None or conv != now["conv"]
                if fresh or turn != now["turn"] or kind in ("message", None):
                    if now:
                        now["text"] = "".join(now["text"])
                        rows.append(body(now))
                    number = 0 if fresh else number + 1
                    now = {"conv": conv, "turn": turn, "n": number, "role": role or "", "text": [text or ""]}
                elif kind == "edit":
                    now["role"], now["text"] = role or now["role"], [text or ""]
                else:
                    now["text"].append(text or "")
            if rows:
                yield _batch(rows)
                rows = []
        if now:
            now["text"] = "".join(now["text"])
            yield _batch([body(now)])

    return dealt.mapInArrow(fold, PARTS)


def _batch(rows) -> pa.RecordBatch:
    c = list(zip(*rows, strict=True))
    return pa.RecordBatch.from_arrays([pa.array(v, t) for v, t in zip(c, (pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.int64()), strict=True)], ["conv_id", "message", "body", "loss_from", "loss_to"])


def parse(body: str) -> tuple[str, str]:
    """Role and text of a rendered message."""
    if not body.startswith(START) or not body.endswith(END + "\n"):
        raise ValueError("a message without its marks")
    role, text = body[len(START) : -len(END) - 1].split("\n", 1)
    return unescape(role), unescape(text)


def digests(parts: DataFrame) -> DataFrame:
    """Per conversation, read back from its rendered parts as ``render`` deals them out: conv_id, n_turns,
    turns_sha256 (of role, line feed, text, line feed of each turn), loss_chars, loss_sha256 (of the text under
    the loss spans, unescaped) and formatted_chars."""
    names = ["conv_id", "n_turns", "turns_sha256", "loss_chars", "loss_sha256", "formatted_chars"]

    def of(batches):
        now, out = None, []

        def close():
            out.append((now["conv"], now["n"], now["turns"].hexdigest(), now["chars"], now["loss"].hexdigest(), now["all"]))

        def batch():
            c = list(zip(*out, strict=True))
            out.clear()
            return pa.RecordBatch.from_arrays([pa.array(v, t) for v, t in zip(c, (pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.string(), pa.int64()), strict=True)], names)

        for b in batches:
            for conv, _, body, lo, hi in zip(*(c.to_pylist() for c in b.columns), strict=True):
                if now is None or now["conv"] != conv:
                    if now:
                        close()
                    now = {"conv": conv, "n": 0, "turns": hashlib.sha256(), "loss": hashlib.sha256(), "chars": 0, "all": 0}
                role, text = parse(body)
                now["turns"].update(f"{role}\n{text}\n".encode())
                if lo is not None:
                    under = unescape(body[lo:hi])
                    now["loss"].update(under.encode())
                    now["chars"] += len(under)
                now["n"] += 1
                now["all"] += len(body)
            if len(out) > 2000:
                yield batch()
        if now:
            close()
        if out:
            yield batch()

    return parts.mapInArrow(of, "conv_id long, n_turns long, turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long")
