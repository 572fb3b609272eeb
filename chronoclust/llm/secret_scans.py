"""Secret scans: fixed patterns, and probabilistic automata inferred from labelled credentials.

Grammar inference: the labelled examples of a format make a prefix tree with visit and end counts; characters that
many examples have in one place (prefixes, separators) have arcs of their own, the rest of an alphabet shares an
arc with the frequencies of its character types. States are merged in red-blue order when their end, arc and type
frequencies agree by Hoeffding's bound, recursively along shared arcs: a random stretch of fixed length stays a
chain of states, one of varying length folds into a loop. A candidate's format likelihood is the mean log-ratio
per character between its best automaton and a background automaton inferred from labelled strings that
are no credentials (identifiers, slugs, hosts, paths, dates, UUIDs).
"""

from __future__ import annotations

import hashlib
import math
import random
import re
import string
from collections import Counter
from collections.abc import Iterable
from dataclasses import dataclass, field

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.workers import tidy

KINDS = ("assign", "access", "hex")
#: Fixed patterns of the base kinds.
_ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.IGNORECASE | re.ASCII)
_ACCESS = re.compile(r"AKIA[A-Z0-9]+")
_HEX = re.compile(r"[0-9a-f]{24,}")
_RUN = re.compile(r"(?<![A-Za-z0-9+/_.=-])[A-Za-z0-9+/_.=-]{16,}")
#: Share of a state's visits, and least number of them, from which a character has an arc of its own.
LITERAL, LEAST_SEEN = 0.2, 5
#: A credential can begin after, or end before, any of these.
SEPARATORS = "=.-_+/"


def base_spans(text: str) -> list[tuple[int, int, str]]:
    """(start, end, kind) in code points, by start and then by kind as listed in KINDS."""
    found = []
    if "=" in text or ":" in text:
        found += [(m.start(), m.end(), 0) for m in _ASSIGN.finditer(text) if len(m[2]) >= 6]
    if "AKIA" in text:
        found += [(m.start(), m.end(), 1) for m in _ACCESS.finditer(text) if m.end() - m.start() >= 20]
    found += [(m.start(), m.end(), 2) for m in _HEX.finditer(text)]
    return [(a, b, KINDS[k]) for a, b, k in sorted(found, key=lambda x: (x[0], x[2]))]


#: Character types of an emission, with the number of characters of each.
_TYPES = {"d": string.digits, "h": "abcdef", "l": "ghijklmnopqrstuvwxyz", "H": "ABCDEF", "U": "GHIJKLMNOPQRSTUVWXYZ", "p": "+/", "s": "_-", "e": "=."}
_TYPE = {c: t for t, chars in _TYPES.items() for c in chars}


@dataclass
class State:
    """A state of a prefix tree or of the automaton folded from it.

    ``literal``: characters that have an arc of their own (state, visits); ``others``: the state that all other characters
    lead to, and how often each type of them was seen there."""

    visits: int = 0
    stops: int = 0
    literal: dict[str, list] = field(default_factory=dict)
    others: int | None = None
    types: dict[str, int] = field(default_factory=dict)


@dataclass
class Automaton:
    """States with log probabilities: literal[c] = (next, log p); others[type] = (next, log p of the type);
    within[c] = log p of a character among those of its type."""

    literal: list[dict[str, tuple[int, float]]]
    others: list[dict[str, tuple[int, float]]]
    ends: list[float]
    within: dict[str, float]

    def _step(self, state: int, c: str) -> tuple[int, float] | None:
        arc = self.literal[state].get(c)
        if arc is None and (arc := self.others[state].get(_TYPE.get(c, ""))) is not None:
            return arc[0], arc[1] + self.within[c]
        return arc

    def stops(self, word: str, at: list[int]) -> dict[int, float]:
        """Log likelihood of each prefix of the lengths ``at`` (ascending) that can be made."""
        state, total, out, wanted = 0, 0.0, {}, set(at)
        for i, c in enumerate(word[: at[-1]]):
            arc = self._step(state, c)
            if arc is None:
                return out
            state, total = arc[0], total + arc[1]
            if i + 1 in wanted and self.ends[state] > -math.inf:
                out[i + 1] = total + self.ends[state]
        return out

    def likelihood(self, word: str, floor: float = -math.inf) -> float:
        """Log likelihood of the characters; ``floor`` replaces the probability of an unknown arc or end."""
        state, total = 0, 0.0
        for c in word:
            arc = self._step(state, c)
            if arc is None:
                if floor == -math.inf:
                    return floor
                total += floor
                continue
            state, total = arc[0], total + arc[1]
        return total + max(self.ends[state], floor)


def prefix_tree(examples: list[str]) -> list[State]:
    """The prefix tree of the examples. A character that a share ``LITERAL`` of a state's visits goes on with has an arc of its
    own there, and so has a dot; the rest of an alphabet shares one arc, so visits do not thin out."""
    states, todo = [State()], [(0, 0, examples)]
    while todo:
        at, i, words = todo.pop()
        here = states[at]
        here.visits, here.stops = len(words), sum(len(w) == i for w in words)
        following: dict[str, list[str]] = {}
        for w in words:
            if len(w) > i:
                following.setdefault(w[i], []).append(w)
        rest = []
        for c, group in sorted(following.items()):
            if len(group) >= max(LEAST_SEEN, LITERAL * len(words)) or (c == "." and len(group) > 1):
                states.append(State())
                here.literal[c] = [len(states) - 1, len(group)]
                todo.append((len(states) - 1, i + 1, group))
            else:
                rest += group
                here.types[_TYPE.get(c, "e")] = here.types.get(_TYPE.get(c, "e"), 0) + len(group)
        if rest:
            states.append(State())
            here.others = len(states) - 1
            todo.append((len(states) - 1, i + 1, rest))
    return states


def infer(examples: Iterable[str], alpha: float = 0.05) -> Automaton:
    """Fold the prefix tree of the examples into a probabilistic automaton, states in red-blue order."""
    examples = list(examples)
    states = prefix_tree(examples)
    bound = math.sqrt(0.5 * math.log(2 / alpha))

    def differs(k1, n1, k2, n2):
        return n1 and n2 and abs(k1 / n1 - k2 / n2) > bound * (1 / math.sqrt(n1) + 1 / math.sqrt(n2))

    def shared(x: State, y: State) -> list[tuple[int, int]]:
        pairs = [(x.literal[c][0], y.literal[c][0]) for c in x.literal.keys() & y.literal.keys()]
        return pairs + ([(x.others, y.others)] if x.others is not None and y.others is not None else [])

    def compatible(a: int, b: int) -> bool:
        todo, seen = [(a, b)], set()
        while todo:
            pair = todo.pop()
            if pair in seen:
                continue
            seen.add(pair)
            x, y = states[pair[0]], states[pair[1]]
            if differs(x.stops, x.visits, y.stops, y.visits):
                return False
            if any(differs(x.literal.get(c, (0, 0))[1], x.visits, y.literal.get(c, (0, 0))[1], y.visits) for c in x.literal.keys() | y.literal.keys()):
                return False
            if any(differs(x.types.get(t, 0), x.visits, y.types.get(t, 0), y.visits) for t in x.types.keys() | y.types.keys()):
                return False
            todo += shared(x, y)
        return True

    def fold(a: int, b: int) -> None:
        todo, seen = [(a, b)], set()
        while todo:
            pair = todo.pop()
            if pair[0] == pair[1] or pair in seen:
                continue
            seen.add(pair)
            x, y = states[pair[0]], states[pair[1]]
            todo += shared(x, y)
            x.visits, x.stops = x.visits + y.visits, x.stops + y.stops
            for t, n in y.types.items():
                x.types[t] = x.types.get(t, 0) + n
            for c, (to, n) in y.literal.items():
                x.literal.setdefault(c, [to, 0])[1] += n
            if x.others is None:
                x.others = y.others

    def arcs(x: State) -> list[int]:
        return [to for to, _ in x.literal.values()] + ([x.others] if x.others is not None else [])

    def redirect(parent: State, old: int, new: int) -> None:
        for arc in parent.literal.values():
            arc[0] = new if arc[0] == old else arc[0]
        parent.others = new if parent.others == old else parent.others

    red, fringe = [0], [(0, to) for to in arcs(states[0])]
    while fringe:
        fringe.sort(key=lambda e: (-states[e[1]].visits, e))
        parent, blue = fringe[0]
        for r in red:
            if r and compatible(r, blue):  # the start keeps its own literal arcs
                redirect(states[parent], blue, r)
                fold(r, blue)
                break
        else:
            red.append(blue)
        known = set(red)
        fringe = [(r, to) for r in red for to in arcs(states[r]) if to not in known]
    number = {r: i for i, r in enumerate(red)}
    literal, others, ends = [], [], []
    for r in red:
        x = states[r]
        n = sum(k for _, k in x.literal.values()) + sum(x.types.values()) + x.stops
        literal.append({c: (number[to], math.log(k / n)) for c, (to, k) in x.literal.items()})
        spread, told = sum(x.types.values()), {}
        if x.others is not None and spread:
            # a type that was not seen keeps half a visit
            told = {t: (number[x.others], math.log((x.types.get(t, 0) + 0.5) / (spread + 0.5 * len(_TYPES)) * spread / n)) for t in _TYPES}
        others.append(told)
        ends.append(math.log(x.stops / n) if x.stops else -math.inf)
    seen = Counter("".join(examples))
    within = {c: math.log((seen[c] + 1) / (sum(seen[o] for o in chars) + len(chars))) for chars in _TYPES.values() for c in chars}
    return Automaton(literal, others, ends, within)


def labelled_formats(per_format: int = 150, seed: int = 7) -> dict[str, list[str]]:
    """The bounded labelled sample: made-up credentials of public formats, and strings that are none
    (class "none"). ``per_format`` bounds the examples of a format."""
    r = random.Random(seed)
    draw = lambda alphabet, n: "".join(r.choice(alphabet) for _ in range(n))
    alnum, b64 = string.ascii_letters + string.digits, string.ascii_letters + string.digits + "+/"
    low, dig = string.ascii_lowercase, string.digits
    #: Words that identifiers are made of.
    common = "get set is has user name file index value count list item node key data page view model table config parse build update read write open close first last next size type group order status message".split()
    word = lambda: r.choice(common)
    some = lambda make: [make() for _ in range(per_format)]
    return {
        "cloud_id": some(lambda: r.choice(("AKIA", "ASIA")) + draw(string.ascii_uppercase + "234567", 16)),
        "cloud_key": some(lambda: draw(b64, 40)),
        "forge": some(lambda: r.choice(("ghp_", "gho_", "ghs_")) + draw(alnum, 36)),
        "chat": some(lambda: f"{r.choice(('xoxb', 'xoxp'))}-{draw(dig, 12)}-{draw(dig, 12)}-{draw(alnum, 24)}"),
        "payment": some(lambda: r.choice(("sk_live_", "rk_live_")) + draw(alnum, 24)),
        "digest": some(lambda: draw("0123456789abcdef", r.choice((32, 40, 64)))),
        "web": some(lambda: f"eyJ{draw(alnum, r.randint(17, 33))}.eyJ{draw(alnum, r.randint(40, 80))}.{draw(alnum + '_-', 43)}"),
        "maps": some(lambda: "AIza" + draw(alnum + "_-", 35)),
        "none": some(lambda: draw(low, r.randint(16, 30)))
        + some(lambda: draw(dig, r.randint(16, 20)))
        + some(lambda: ".".join(str(r.randint(0, 9999)) for _ in range(4)).ljust(16, "0"))
        + some(lambda: f"{draw(low, r.randint(3, 9))}{r.randint(0, 99)}.{draw(low, r.randint(5, 9))}.{r.choice(('com', 'org', 'net'))}")
        + some(lambda: "/".join(draw(low, r.randint(3, 8)) for _ in range(4)) + f"/{r.randint(1, 2030)}.html")
        + some(lambda: f"{r.randint(1990, 2030)}-{r.randint(10, 12)}-{r.randint(10, 28)}-{draw(low, r.randint(5, 20))}")
        + some(lambda: f"{draw(low, 6)}_{draw(low, 7)}_{r.randint(0, 9999)}")
        + some(lambda: "".join(word().capitalize() if r.random() < 0.8 else f"{word()}{r.randint(0, 99)}" for _ in range(r.randint(3, 9))).ljust(16, "x"))
        + some(lambda: "-".join(word() for _ in range(r.randint(3, 9))).ljust(16, "x"))
        + some(lambda: "-".join(draw("0123456789abcdef", n) for n in (8, 4, 4, 4, 12))),
    }


def learn(labelled: dict[str, list[str]]) -> dict[str, Automaton]:
    return {kind: infer(words) for kind, words in labelled.items()}


def format_of(word: str, models: dict[str, Automaton], least: float = 0.5) -> tuple[str, float] | None:
    """The likeliest format and its mean log-ratio over the background, if that is at least ``least``."""
    best = max(((m.likelihood(word), k) for k, m in models.items() if k != "none"), default=(-math.inf, ""))
    if best[0] == -math.inf:
        return None
    ratio = (best[0] - models["none"].likelihood(word, floor=math.log(1e-3))) / len(word)
    return (best[1], ratio) if ratio >= least else None


def credential_end(text: str, ends: list[int], models: dict[str, Automaton], least: float = 0.5) -> int | None:
    """The last of ``ends`` (ascending) up to which ``text`` looks like a credential."""
    best: dict[int, float] = {}
    for kind, m in models.items():
        if kind != "none":
            for end, value in m.stops(text, ends).items():
                best[end] = max(value, best.get(end, -math.inf))
    for end in sorted(best, reverse=True):
        word = text[:end]
        if (best[end] - models["none"].likelihood(word, floor=math.log(1e-3))) / end >= least:
            return end
    return None


def all_spans(text: str, models: dict[str, Automaton]) -> list[tuple[int, int, str]]:
    """Base spans, and a span "learned" for each other stretch of 16 characters or more that looks like a
    credential and overlaps no base span. A stretch begins with a run or after a separator in it, and
    ends with the run or before a separator; the first beginning counts, and its last end."""
    base = base_spans(text)
    more = []
    for m in _RUN.finditer(text):
        a, b = m.span()
        while b > a and text[b - 1] in ".=-/":  # punctuation of the sentence around it
            b -= 1
        near = [(x, y) for x, y, _ in base if x < b and a < y]
        inner = [i for i in range(a, b) if text[i] in SEPARATORS]
        done = a
        for begin in (a, *(i + 1 for i in inner)):
            if begin < done or b - begin < 16 or text[begin] in SEPARATORS[:-1] and begin > a:
                continue
            ends = [e - begin for e in (*inner, b) if e - begin >= 16 and not any(x < e and begin < y for x, y in near)]
            if ends and (end := credential_end(text[begin:b], ends, models)):
                done = begin + end
                more.append((begin, done, "learned"))
    order = {k: i for i, k in enumerate((*KINDS, "learned"))}
    return sorted(base + more, key=lambda x: (x[0], order[x[2]]))


def redacted(text: str, spans: list[tuple[int, int, str]]) -> str:
    out, at = [], 0
    for a, b, kind in spans:
        if b <= at:
            continue
        if a >= at:
            out += [text[at:a], f"[{kind}]"]
        at = max(at, b)
    return "".join(out) + text[at:]


def secret_spans(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", labelled: dict[str, list[str]] | None = None) -> DataFrame:
    """One row per row of ``docs``: doc_id, n_assign, n_access, n_hex, base_sha256, spans, n_learned.

    Spans are ``kind:start:end`` in code points (end exclusive) by start and then kind, comma-joined;
    base_sha256 covers the base kinds only. ``labelled`` are the credentials to learn from, by format
    (default: :func:`labelled_formats`). A null or empty text has no spans. Null and repeated ids are
    passed through row by row; other columns are ignored; an empty table gives an empty result.
    """
    models = learn(labelled or labelled_formats())

    def run(batches):
        for batch in batches:
            rows = []
            for t in batch.column(1).to_pylist():
                spans = all_spans(t or "", models)
                kinds = [k for _, _, k in spans]
                joined = lambda keep: ",".join(f"{k}:{a}:{b}" for a, b, k in spans if keep(k))  # noqa: B023, E731
                rows.append((*map(kinds.count, KINDS), hashlib.sha256(joined(lambda k: k in KINDS).encode()).hexdigest(), joined(bool), kinds.count("learned")))
            columns = list(zip(*rows, strict=True)) or [[]] * 6
            types = [pa.int64()] * 3 + [pa.string()] * 2 + [pa.int64()]
            yield pa.RecordBatch.from_arrays([batch.column(0), *[pa.array(c, t) for c, t in zip(columns, types, strict=True)]], names=["doc_id", "n_assign", "n_access", "n_hex", "base_sha256", "spans", "n_learned"])

    picked = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    return picked.mapInArrow(tidy(run), "doc_id long, n_assign long, n_access long, n_hex long, base_sha256 string, spans string, n_learned long")


def without_secrets(docs: DataFrame, text_col: str = "text", labelled: dict[str, list[str]] | None = None) -> DataFrame:
    """``docs`` with every span replaced by its kind in brackets; all rows and columns stay. Nulls stay null."""
    models = learn(labelled or labelled_formats())
    at = docs.columns.index(text_col)

    def run(batches):
        for batch in batches:
            texts = [t if t is None else redacted(t, all_spans(t, models)) for t in batch.column(at).to_pylist()]
            columns = list(batch.columns)
            columns[at] = pa.array(texts, pa.string())
            yield pa.RecordBatch.from_arrays(columns, names=batch.schema.names)

    return docs.mapInArrow(tidy(run), docs.schema)
