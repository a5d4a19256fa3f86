"""Secret scans with one combined deterministic automaton.

All rules, whole, are compiled into one minimal automaton whose transition arrays are broadcast. Every text is
read once, byte by byte, whatever the number of rules. Where a rule matched, its spans are placed in linear time:
its automaton read backwards tells where matches begin, its anchored one how long each is.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from scanspark.llm.automata import Dfa, Pattern, Scanner, compile_rules
from scanspark.llm.common import claim, keeps, map_rows, sha256, texts


@dataclass(frozen=True)
class Rule:
    """``least`` is the shortest match (or, with ``value``, trailing value) that counts, ``strict`` what a match must be
    like in full; matches that fail are dropped but use up their text."""

    kind: str
    pattern: str
    least: int = 1
    any_case: str = ""  #: leading part of the pattern whose letters are in either case
    value: str = ""  #: class of the trailing value that ``least`` measures
    strict: str = ""

    def tree(self) -> Pattern:
        head = Pattern(self.any_case, any_case=True)
        rest = Pattern(self.pattern)
        rest.tree = ("seq", [head.tree, rest.tree])
        return rest


#: The three base rules of the contract. Runs of 32 or more are the runs of one or more less the short ones.
BASE_RULES = (
    Rule("assign", r"""["']?\x20*[:=]\x20*["']?[A-Za-z0-9+/_.=\-]+""", 8, "(password|passwd|secret|token|api_?key)", "[A-Za-z0-9+/_.=-]"),
    Rule("access", "AKIA[A-Z0-9]+", 16),
    Rule("hex", "[0-9a-f]{32,}"),
)
#: Public key and token formats that the base rules do not name.
MORE_RULES = (
    Rule("private_key", r"-----BEGIN [A-Z ]*PRIVATE KEY-----"),
    Rule("forge_token", "gh[pousr]_[A-Za-z0-9]+", 24),
    Rule("chat_token", r"xox[abprs]\-[A-Za-z0-9\-]+", 15),
    Rule("jwt", r"eyJ[A-Za-z0-9_\-]+\.[A-Za-z0-9_\-]+\.[A-Za-z0-9_\-]+", strict=r"eyJ[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]+"),
)
RULES = BASE_RULES + MORE_RULES

_HEAD = re.compile(r"""["']?\x20*[:=]\x20*["']?""")


@dataclass(frozen=True)
class Compiled:
    rules: tuple[Rule, ...]
    every: Dfa
    starts: tuple[Dfa, ...]
    single: tuple[Dfa, ...]


def compile_all(rules: tuple[Rule, ...] = RULES) -> Compiled:
    """``every`` tells the rules that match anywhere; per rule, one backward automaton finds starts, one anchored one ends."""
    trees = [r.tree() for r in rules]
    return Compiled(rules, compile_rules(trees, True), tuple(compile_rules([t], True, True) for t in trees), tuple(compile_rules([t], False) for t in trees))


class Engine:
    def __init__(self, compiled: Compiled):
        self.rules, self.compiled = compiled.rules, compiled
        self.every = Scanner(compiled.every)
        self.every.quiet()
        self.starts = [Scanner(d) for d in compiled.starts]
        self.single = [Scanner(d) for d in compiled.single]

    def spans(self, text: str) -> list[tuple[str, int, int]]:
        """(kind, start, end) in code points by start, then rule order; ends are exclusive."""
        data = text.encode()
        hit = self.every.found(data.translate(self.every.dfa.byte_class))
        if not hit:
            return []
        found = [(a, b, k) for k in range(len(self.rules)) if hit >> k & 1 for a, b in self._place(k, data)]
        found.sort(key=lambda x: (x[0], x[2]))
        if data.isascii():
            return [(self.rules[k].kind, a, b) for a, b, k in found]
        out, at, chars = [], 0, 0
        for a, b, k in found:
            chars += len(data[at:a].decode("utf-8", "replace"))
            at = a
            out.append((self.rules[k].kind, chars, chars + len(data[a:b].decode())))
        return out

    def _place(self, k: int, data: bytes) -> Iterator[tuple[int, int]]:
        """Leftmost non-overlapping longest matches of one rule; those that do not count use up their text."""
        rule, back, ahead = self.rules[k], self.starts[k], self.single[k]
        classes, at = data.translate(ahead.dfa.byte_class), 0
        for read in reversed(back.ends(data[::-1].translate(back.dfa.byte_class))):
            a = len(data) - read
            if a < at:
                continue
            at = ahead.longest(classes, a)
            match = data[a:at].decode()
            if self._size(rule, match) >= rule.least and (not rule.strict or re.fullmatch(rule.strict, match)):
                yield a, at

    @staticmethod
    def _size(rule: Rule, match: str) -> int:
        if not rule.value:
            return len(match)
        key = re.match(rule.any_case, match, re.I | re.A)
        return len(match) - _HEAD.match(match, key.end()).end()


_ENGINES: dict[int, Engine] = {}
keeps("secrets", _ENGINES.clear)


def _engine(table) -> Engine:
    claim("secrets")
    compiled = table.value
    if id(compiled) not in _ENGINES:
        _ENGINES.clear()
        _ENGINES[id(compiled)] = Engine(compiled)
    return _ENGINES[id(compiled)]


def _listed(spans: list) -> str:
    return ",".join([f"{k}:{a}:{b}" for k, a, b in spans])


def scan(docs: DataFrame, rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """doc_id, n_assign, n_access, n_hex, base_sha256, spans per row; map-only.

    Null and empty texts have no spans; equal rows give equal rows; texts of any length are read whole.
    """
    table = docs.sparkSession.sparkContext.broadcast(compile_all(rules))
    base = tuple(r.kind for r in BASE_RULES)

    def make():
        engine = _engine(table)

        def work(c: dict) -> dict:
            found = [engine.spans(t) for t in texts(c["text"])]
            out = {f"n_{k}": [sum(s[0] == k for s in x) for x in found] for k in base}
            return out | {"doc_id": c["doc_id"], "base_sha256": [sha256(_listed([s for s in x if s[0] in base])) for x in found], "spans": [_listed(x) for x in found]}

        return work

    return map_rows(docs.select(F.col("doc_id").cast("long"), "text"), make, "doc_id long, n_assign long, n_access long, n_hex long, base_sha256 string, spans string")


def redact(docs: DataFrame, mark: str = "[SECRET]", rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """The same rows with every span (united where they overlap) replaced by ``mark``; n_chars follows the text.

    Rows without spans are unchanged, null texts stay null, and columns besides text and n_chars pass through.
    """
    table = docs.sparkSession.sparkContext.broadcast(compile_all(rules))
    has_count = "n_chars" in docs.columns

    def make():
        engine = _engine(table)

        def clean(text: str | None) -> str | None:
            if not text:
                return text
            out, end = [], 0
            for _, a, b in engine.spans(text):
                if a >= end:
                    out += [text[end:a], mark]
                end = max(end, b)
            return "".join(out) + text[end:] if out else text

        def work(c: dict) -> dict:
            old = c["text"].to_pylist()
            new = [clean(t) for t in old]
            out = dict(c) | {"text": new}
            if has_count:
                out["n_chars"] = [len(y) if y is not None and y != x else n for x, y, n in zip(old, new, c["n_chars"].to_pylist())]
            return out

        return work

    return map_rows(docs, make, docs.schema)


def query(docs: DataFrame) -> DataFrame:
    return scan(docs)
