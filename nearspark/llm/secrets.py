"""Secret scans: all rules in one minimal automaton, one pass over the bytes, exact spans of the rules that fire.

Null and empty texts have no spans, very long ones are read in full. Each document is judged by itself, so ties, repeated rows
and extra columns do not matter; an empty table gives an empty result.
"""

from __future__ import annotations

import hashlib
from dataclasses import dataclass
from functools import cache

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .automaton import Dfa, by_byte, compile_rules, longest, scan
from .common import byte_texts, empty_text, map_text, schema_of


@dataclass(frozen=True)
class Rule:
    """A match is the longest head followed by the longest tail; one whose tail is under min_tail bytes is dropped, but its text is used up."""

    kind: str
    head: str
    tail: str
    min_tail: int
    either_case: bool = False


# The rules. The first three are the base, in their order.
RULES = (
    Rule("assign", r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?""", "[A-Za-z0-9+/_.=-]+", 6, True),
    Rule("access", "AKIA", "[A-Z0-9]+", 16),
    Rule("hex", "", "[0-9a-f]+", 24),
    Rule("vendor", "(gh[pousr]|github_pat)_", "[A-Za-z0-9_]+", 30),
    Rule("chat", "xox[abprs]-", "[A-Za-z0-9-]+", 20),
    Rule("jwt", r"eyJ[A-Za-z0-9_-]+\.eyJ[A-Za-z0-9_-]+\.", "[A-Za-z0-9_-]+", 16),
    Rule("pem", "-----BEGIN [A-Z ]*PRIVATE KEY", "-----", 5),
)
BASE = ("assign", "access", "hex")


@cache
def combined(rules: tuple[Rule, ...] = RULES) -> Dfa:
    """Every kept match holds its rule's head and the first bytes of its tail; the automaton fires on just that.

    A rule with a head needs two bytes of tail to fire, one without needs all min_tail: counters of several rules at once
    would multiply the states. What a rule that fired matches, spans_of() says.
    """
    return compile_rules([(f"({r.head}){_trigger(r)}" if r.head else _trigger(r), r.either_case) for r in rules], anchored=False)


def _trigger(rule: Rule) -> str:
    return f"{rule.tail[:-1]}{{{min(rule.min_tail, 2) if rule.head else rule.min_tail}}}" if rule.tail.endswith("+") else rule.tail


@cache
def _exact(rule: Rule):
    parts = []
    for text in (rule.head, rule.tail):
        dfa = compile_rules([(text, rule.either_case)], anchored=True)
        parts.append((dfa, *by_byte(dfa)))
    head, tail = parts
    opens = head if rule.head else tail
    first = np.array([opens[1][opens[0].start][c] != opens[0].dead for c in range(256)])
    return head, tail, first


def spans_of(rule: Rule, data: bytes) -> list[tuple[int, int]]:
    """Leftmost matches that do not overlap, as byte offsets."""
    head, tail, first = _exact(rule)
    out, free = [], 0
    for at in np.flatnonzero(first[np.frombuffer(data, np.uint8)]).tolist():
        if at < free:
            continue
        mid = longest(*head, data, at)
        end = longest(*tail, data, mid) if mid >= 0 else -1
        if end > mid >= 0:
            free = end
            if end - mid >= rule.min_tail:
                out.append((at, end))
    return out


def find(datas: list[bytes], rules: tuple[Rule, ...] = RULES, dfa: Dfa | None = None) -> list[list[tuple[int, str, int]]]:
    """Per text its spans (start, kind, end) in code points, by start and then by the rules' order."""
    dfa = dfa or combined(rules)
    out: list[list[tuple[int, str, int]]] = [[] for _ in datas]
    if not datas:
        return out
    joined = np.frombuffer(b"\n".join(datas) + b"\n", np.uint8)
    ends = np.cumsum([len(d) + 1 for d in datas])
    at, bits = scan(dfa, joined)
    fired = np.zeros(len(datas), np.int64)
    np.bitwise_or.at(fired, np.searchsorted(ends, at, side="right"), bits)
    for i in np.flatnonzero(fired).tolist():
        data, spans = datas[i], []
        for k, rule in enumerate(rules):
            if fired[i] >> k & 1:
                spans += [(a, k, b) for a, b in spans_of(rule, data)]
        if not data.isascii():
            inner = np.concatenate([[0], np.cumsum(np.frombuffer(data, np.uint8) & 0xC0 == 0x80)])
            spans = [(a - int(inner[a]), k, b - int(inner[b])) for a, k, b in spans]
        out[i] = [(a, rules[k].kind, b) for a, k, b in sorted(spans)]
    return out


def _said(spans) -> str:
    return ",".join(f"{kind}:{a}:{b}" for a, kind, b in spans)


def scan_secrets(docs: DataFrame, rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """doc_id, the counts of the base kinds, the digest of the base spans, and all spans as kind:start:end."""
    dfa = combined(rules)

    def make():
        def kernel(batch):
            found = find(byte_texts(batch), rules, dfa)
            base = [[s for s in spans if s[1] in BASE] for spans in found]
            out = {"doc_id": batch.column("doc_id"), "base_sha256": [hashlib.sha256(_said(b).encode()).hexdigest() for b in base], "spans": [_said(s) for s in found]}
            return out | {f"n_{kind}": [sum(s[1] == kind for s in b) for b in base] for kind in BASE}

        return kernel

    return map_text(empty_text(docs), "doc_id long, n_assign long, n_access long, n_hex long, base_sha256 string, spans string", make)


def redact(docs: DataFrame, rules: tuple[Rule, ...] = RULES, mark: str = "[secret]") -> DataFrame:
    """The documents with each stretch covered by spans replaced by `mark`, and n_chars counted again; all rows stay."""
    dfa = combined(rules)
    cols = docs.columns

    def make():
        def kernel(batch):
            texts = batch.column("text").to_pylist()
            found = find([(t or "").encode() for t in texts], rules, dfa)
            out = {name: batch.column(name) for name in batch.schema.names}
            out["text"] = [_masked(t, s, mark) if s else t for t, s in zip(texts, found, strict=True)]
            return out

        return kernel

    out = map_text(docs, schema_of(docs), make)
    return out.withColumn("n_chars", F.length("text").cast("long")).select(*cols) if "n_chars" in cols else out


def _masked(text: str, spans, mark: str) -> str:
    parts, free = [], 0
    for a, _, b in spans:
        if a >= free:
            parts += [text[free:a], mark]
        free = max(free, b)
    return "".join(parts) + text[free:]
