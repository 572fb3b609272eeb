"""Chat formatting with DataFrame functions only.

A declarative template gives the marks of a turn, the roles, which roles are trained on, and the
finite-state machine of allowed successions. The machine runs over the roles of a conversation; each of its
transitions emits the segments of one turn (mark, text, mark) with a loss flag each, and its last state
tells whether the order was valid. Texts cannot forge marks: one character of every mark, and the escape
character itself, are written as two-character escapes, which are derived from the template, and
:func:`read_back` undoes them.
"""

from __future__ import annotations

from dataclasses import dataclass, field
from functools import cached_property
from itertools import product

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .columns import once

ERROR = "error"


@dataclass(frozen=True)
class Template:
    open: str = "### {role}: "
    close: str = " </turn>\n"
    loss: tuple[str, ...] = ("assistant",)
    start: str = "begin"
    #: (state, role) -> next state; a missing entry is an error state that is never left.
    moves: dict[tuple[str, str], str] = field(default_factory=lambda: {("begin", "system"): "told", ("begin", "user"): "asked", ("told", "user"): "asked", ("asked", "assistant"): "answered", ("answered", "user"): "asked"})
    accept: tuple[str, ...] = ("answered",)

    @cached_property
    def marks(self) -> tuple[str, str, str]:
        """Head, tail and close of a turn."""
        head, tail = self.open.split("{role}")
        if not tail or not self.close:
            raise ValueError("a turn needs a mark after its role and one after its text")
        return head, tail, self.close

    @cached_property
    def states(self) -> tuple[str, ...]:
        """All states; the machine's trace names a state by the letter of its place."""
        named = sorted({self.start, *(s for s, _ in self.moves), *self.moves.values()} - {ERROR})
        if len(named) > 50:
            raise ValueError("too many states")
        return (*named, ERROR)

    @cached_property
    def escapes(self) -> dict[str, list[tuple[str, str]]]:
        """For texts and for roles: (character, its escape), the escape character first.

        One character of each mark never stands in an escaped text (of the tail: in an escaped role), so a mark can be
        found only where that character stands in a mark; it is chosen so that no other mark, whatever surrounds
        it, reads like it there."""
        head, tail, close = self.marks
        code = next((c for c in "\\^~`|" if c not in head + tail + close), None)
        best = None
        for guards in product(_by_use(head) or [""], _by_use(tail), _by_use(close)):
            if code and not _mistaken(close, guards[2], (head, tail, close)) and not _mistaken(tail, guards[1], (tail,)):
                best = guards
                break
        if best is None:
            raise ValueError("the marks of this template cannot be told apart")
        letters = iter([c for c in "bhlcdefgijkmn" if c not in best])
        told = {code: code + next(letters)}
        for g in (best[0], best[2], best[1]):
            if g and g not in told:
                told[g] = code + next(letters)
        text = [(c, e) for c, e in told.items() if c in (code, best[0], best[2])]
        return {"text": text, "role": list(told.items())}


def _by_use(mark: str) -> list[str]:
    """Characters of a mark, signs before letters and white space: what is rare in texts is escaped first."""
    return sorted(dict.fromkeys(mark), key=lambda c: (c.isalnum(), c.isspace(), mark.index(c)))


def _mistaken(mark: str, guard: str, others: tuple[str, ...]) -> bool:
    """Whether ``mark`` can be read at a wrong place over one of ``others``, any text standing around it."""
    for other in others:
        for at, own in product([i for i, c in enumerate(other) if c == guard], [i for i, c in enumerate(mark) if c == guard]):
            if mark == other and at == own:
                continue
            shift = at - own
            if all(mark[i] == other[i + shift] for i in range(len(mark)) if 0 <= i + shift < len(other)):
                return True
    return False


def escape(text: Column, pairs: list[tuple[str, str]]) -> Column:
    for plain, coded in pairs:
        text = F.replace(text, F.lit(plain), F.lit(coded))
    return text


def unescape(text: Column, pairs: list[tuple[str, str]]) -> Column:
    for plain, coded in reversed(pairs):
        text = F.replace(text, F.lit(coded), F.lit(plain))
    return text


def _letter(t: Template, state: str) -> str:
    return chr(ord("A") + t.states.index(state))


def _trace(turns: Column, t: Template) -> Column:
    """The machine's run over the roles: the letters of its states, the first one before the first turn."""

    def step(run: Column, turn: Column) -> Column:
        move = F.lit(_letter(t, ERROR))
        for (at, role), to in t.moves.items():
            move = F.when((F.right(run, F.lit(1)) == _letter(t, at)) & (turn["role"] == role), F.lit(_letter(t, to))).otherwise(move)
        return F.concat(run, move)

    return F.aggregate(turns, F.lit(_letter(t, t.start)), step)


def formatted(conversations: DataFrame, template: Template | None = None, id_col: str = "conv_id", turn_col: str = "turn", role_col: str = "role", text_col: str = "text") -> DataFrame:
    """One row per conversation: conv_id, segments array<struct<text, loss, state>>, formatted, valid, state.

    The machine emits the segments: each turn's opening mark, text and closing mark, with the state that
    the turn leads to. Turns are ordered by number, equal numbers by role and text; null numbers come first. A null
    role or text counts as empty. Rows with a null conversation id form one conversation. A conversation
    is one row of output, so its turns are gathered in one task; nothing else is. ``valid`` tells
    whether the roles were accepted by the machine; turns of the error state are emitted all the same.
    Other columns are ignored; an empty table gives an empty result.
    """
    t = template or Template()
    head, tail, close = t.marks
    row = F.struct(F.col(turn_col).cast("long").alias("turn"), F.coalesce(F.col(role_col).cast("string"), F.lit("")).alias("role"), F.coalesce(F.col(text_col).cast("string"), F.lit("")).alias("text"))
    gathered = conversations.select(F.col(id_col).cast("long").alias("conv_id"), row.alias("t")).groupBy("conv_id").agg(F.sort_array(F.collect_list("t")).alias("turns"))
    run = once(gathered, "trace", _trace(F.col("turns"), t))
    named = F.array(*[F.lit(s) for s in t.states])
    state_of = lambda letter: F.get(named, F.ascii(letter) - F.lit(ord("A")))

    def emitted(turn: Column, i: Column) -> Column:
        state = state_of(F.substring(F.col("trace"), i + F.lit(2), F.lit(1)))
        part = lambda text, loss: F.struct(text.alias("text"), loss.alias("loss"), state.alias("state"))
        opened = F.concat(F.lit(head), escape(turn["role"], t.escapes["role"]), F.lit(tail))
        return F.array(part(opened, F.lit(False)), part(escape(turn["text"], t.escapes["text"]), turn["role"].isin(*t.loss)), part(F.lit(close), F.lit(False)))

    made = once(run, "segments", F.flatten(F.transform("turns", emitted))).select("conv_id", "segments", state_of(F.right("trace", F.lit(1))).alias("state"))
    return made.select("conv_id", "segments", F.array_join(F.transform("segments", lambda s: s["text"]), "").alias("formatted"), F.col("state").isin(*t.accept).alias("valid"), "state")


def read_back(output: DataFrame, template: Template | None = None) -> DataFrame:
    """conv_id, turns array<struct<role, text>> recovered from ``formatted``, loss_text: all text under the loss
    mask, recovered from the segments; formatted_chars, valid and state."""
    t = template or Template()
    head, tail, close = t.marks
    pattern = "\\Q" + close.replace("\\E", "\\E\\\\E\\Q") + "\\E"
    lines = F.filter(F.split(F.col("formatted"), pattern), lambda s: F.length(s) > 0)

    def turn(line: Column) -> Column:
        inner = F.substr(line, F.lit(len(head) + 1))
        role = F.split_part(inner, F.lit(tail), F.lit(1))
        return F.struct(unescape(role, t.escapes["role"]).alias("role"), unescape(F.substr(inner, F.length(role) + F.lit(len(tail) + 1)), t.escapes["text"]).alias("text"))

    masked = F.filter("segments", lambda s: s["loss"])
    said = F.array_join(F.transform(masked, lambda s: unescape(s["text"], t.escapes["text"])), "")
    return output.select("conv_id", F.transform(lines, turn).alias("turns"), said.alias("loss_text"), F.length("formatted").cast("long").alias("formatted_chars"), "valid", "state")


def digests(conversations: DataFrame, template: Template | None = None, **columns) -> DataFrame:
    """conv_id, n_turns, turns_sha256, loss_chars, loss_sha256, formatted_chars, valid, state, all
    computed from what :func:`read_back` recovers."""
    made = formatted(conversations, template, **columns)
    back = read_back(made, template)
    told = F.array_join(F.transform("turns", lambda x: F.concat(x["role"], F.lit("\n"), x["text"], F.lit("\n"))), "")
    return back.select("conv_id", F.size("turns").cast("long").alias("n_turns"), F.sha2(told.cast("binary"), 256).alias("turns_sha256"), F.length("loss_text").cast("long").alias("loss_chars"), F.sha2(F.col("loss_text").cast("binary"), 256).alias("loss_sha256"), "formatted_chars", "valid", "state")
