"""License scans: ordered signature rules over texts which a keyword prefilter lets through.

Words are hashed for a whole chunk of texts at once. The phrases of the base list are found as runs
of equal word hashes. The method's own rules (``license_rules``) are regular expressions over a text's
words with one space between them. The prefilter is read off the expressions: each way to match one
holds certain whole words, of which the rarest two are its gate, so a rule runs only on texts that
hold all words of one of its gates, most texts run none, and no match is lost.

A detection is a span with a priority; one that lies within the span of a kept detection of the same
or a better priority is suppressed. Base labels always stay.

Null and empty texts have no words, no labels and score 0. Texts are judged one by one, so repeated
rows and empty tables need no care; ties of priority go to the longer span, then the earlier one.
"""

from __future__ import annotations

import re
from bisect import bisect_right
from dataclasses import dataclass
from re import _parser

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dirtyspj.llm import textkernel as tk
from dirtyspj.llm.license_rules import RULES

#: Phrases and labels of the contract.
BASE = (("gnu general public license", "gpl"), ("apache license", "apache"), ("cc by", "cc-by"), ("mit license", "mit"))
BASE_CONFIDENCE = 0.8
#: Words that many texts hold; a gate takes others where there are any.
COMMON = frozenset("a an all and any are as at be by c copy for free from general has have if in is it license licence licensed licenced may not of on one open or org public released https http software source terms that the this to under use version want what you".encode().split())
#: Ways to match a rule that the prefilter tells apart.
MOST_WAYS = 4096


@dataclass(frozen=True)
class Signature:
    label: str
    pattern: str
    priority: int  # 0 is the best
    confidence: float


def signatures() -> list[Signature]:
    """All rules, in the order in which they are tried."""
    out = []
    for line in RULES.splitlines():
        if line and not line.startswith("#"):
            label, priority, confidence, pattern = (x.strip() for x in line.split("|", 3))
            out.append(Signature(label, pattern, int(priority), float(confidence)))
    return sorted(out, key=lambda s: s.priority)


def compiled(rule: Signature) -> re.Pattern[bytes]:
    """From word to word; a version number isn't followed by a further figure of it."""
    return re.compile(rb"(?<![^ ])(?:" + rule.pattern.encode() + rb")(?![^ ])" + (rb"(?! \d(?![^ ]))" if rule.priority == 1 else b""))


def ways(pattern: bytes, blank: bytes | None = None) -> set[bytes]:
    """The texts that an expression matches; a class of many characters is ``blank``, or one of its members."""
    out = _ways(_parser.parse(pattern), blank)
    if len(out) > MOST_WAYS:
        raise ValueError(f"too many ways to match {pattern!r}")
    return out


def _ways(parsed, blank: bytes | None) -> set[bytes]:
    out = {b""}
    for op, value in parsed:
        if op is _parser.LITERAL:
            some = {bytes([value])}
        elif op is _parser.IN:
            if all(k is _parser.LITERAL for k, _ in value):
                some = {bytes([v]) for _, v in value}
            else:
                first = next((bytes([v[0]]) for k, v in value if k is _parser.RANGE), b"7")
                some = {first if blank is None else blank}
        elif op is _parser.SUBPATTERN:
            some = _ways(value[3], blank)
        elif op is _parser.BRANCH:
            some = set().union(*(_ways(p, blank) for p in value[1]))
        elif op is _parser.MAX_REPEAT:
            least, most, what = value
            one = _ways(what, blank)
            plain = len(what) == 1 and what[0][0] is _parser.IN
            some = {b"".join([x] * n) for x in one for n in ((max(least, 1),) if plain else range(least, most + 1))} | ({b""} if not least and not plain else set())
        else:
            raise ValueError(f"{op} can't be gated")
        out = {a + b for a in out for b in some}
        if len(out) > MOST_WAYS:
            raise ValueError("too many ways to match")
    return out


def gates(pattern: bytes) -> set[frozenset[bytes]]:
    """Sets of whole words: every match holds all words of one of them."""
    out = set()
    for way in ways(pattern, b"\0"):
        words = sorted({w for w in way.split(b" ") if w and b"\0" not in w}, key=lambda w: (w in COMMON, -len(w), w))
        if not words:
            raise ValueError(f"a match of {pattern!r} needs no whole word")
        out.add(frozenset(words[:2]))
    return {g for g in out if not any(o < g for o in out)}


_WORDS = bytes(b if b >= 0x80 or chr(b).isalnum() else 0x20 for b in range(256)).lower()


class Scanner:
    """Compiled rules with their gates as word hashes."""

    def __init__(self, rules: list[Signature], base=BASE):
        self.rules = [(s, compiled(s)) for s in rules]
        every = [gates(s.pattern.encode()) for s in rules]
        words = sorted({w for some in every for g in some for w in g})
        number = {w: k for k, w in enumerate(words)}
        self.slots = tk.Slots(len(words))
        self.slots.put(np.array([tk.hash_text(w.decode()) for w in words], np.uint64), np.arange(len(words), dtype=np.int32))
        self.by_word: dict[int, list[tuple[int, int]]] = {}  # gates by their first word: (the other or the same word, rule)
        for k, some in enumerate(every):
            for g in some:
                first, *rest = sorted(g, key=lambda w: (w in COMMON, -len(w), w))
                self.by_word.setdefault(number[first], []).append((number[rest[0]] if rest else number[first], k))
        self.base = [([np.uint64(tk.hash_text(w)) for w in phrase.split()], label) for phrase, label in base]

    def detections(self, text: bytes, keywords: set[int]) -> list[tuple[int, int, Signature]]:
        """Kept spans of words, best first."""
        tried = sorted({k for w in keywords for other, k in self.by_word.get(w, ()) if other in keywords})
        if not tried:
            return []
        plain = b" ".join(text.translate(_WORDS).split())
        found, begins = [], None
        for k in tried:
            rule, pattern = self.rules[k]
            for m in pattern.finditer(plain):
                if begins is None:
                    begins = [0, *(x.end() for x in re.finditer(b" ", plain))]
                found.append((bisect_right(begins, m.start()) - 1, bisect_right(begins, m.end() - 1), rule))
        found.sort(key=lambda d: (d[2].priority, d[0] - d[1], d[0], d[2].label))
        kept: list[tuple[int, int, Signature]] = []
        cells: dict[int, list[tuple[int, int]]] = {}  # spans by the 32-word cells they touch, so that long texts stay quick
        for s, e, rule in found:
            if not any(a <= s and e <= b for a, b in cells.get(s >> 5, ())):
                kept.append((s, e, rule))
                for c in range(s >> 5, (e >> 5) + 1):
                    cells.setdefault(c, []).append((s, e))
        return kept

    def scan(self, data: np.ndarray, off: np.ndarray):
        """For each text: (n_words, n_base, first, last, base labels, labels, score, detections as byte spans)."""
        starts, ends, first = tk.runs(data, off, tk.ALNUM)
        words = tk.span_hashes(tk.prefix_sums(data), starts, ends)
        owner = tk.owners(first)
        places: dict[int, list[tuple[int, str]]] = {}
        for phrase, label in self.base:
            n = len(words) - len(phrase) + 1
            if n <= 0:
                continue
            at = np.flatnonzero(words[:n] == phrase[0])
            at = at[owner[at] == owner[at + len(phrase) - 1]]
            for j, h in enumerate(phrase[1:], 1):
                at = at[words[at + j] == h]
            for w in at.tolist():
                places.setdefault(int(owner[w]), []).append((int(w - first[owner[w]]), label))
        at = self.slots.find(words)
        some = np.flatnonzero(at >= 0)
        keywords: dict[int, set[int]] = {}
        for x in np.unique(owner[some] * len(self.slots.keys) + at[some]).tolist():
            t, k = divmod(x, len(self.slots.keys))
            keywords.setdefault(t, set()).add(k)
        for t in range(len(off) - 1):
            here = places.get(t, [])
            kept = self.detections(data[off[t] : off[t + 1]].tobytes(), keywords[t]) if t in keywords else []
            base = sorted({label for _, label in here})
            sure: dict[str, float] = {}
            for _, _, rule in kept:
                sure[rule.label] = max(rule.confidence, sure.get(rule.label, 0.0))
            doubt = (1 - BASE_CONFIDENCE) if here else 1.0
            for label in sorted(sure):
                doubt *= 1 - sure[label]
            spans = [(int(starts[first[t] + s] - off[t]), int(ends[first[t] + e - 1] - off[t]), rule) for s, e, rule in kept]
            yield int(first[t + 1] - first[t]), len(here), min((w for w, _ in here), default=None), max((w for w, _ in here), default=None), ",".join(base), ",".join(sorted({*base, *sure})), 1.0 - doubt, spans


RESULT = "struct<n_words:bigint,n_base:bigint,first_word:bigint,last_word:bigint,base_labels:string,labels:string,score:double,spans:array<struct<start:bigint,end:bigint,label:string>>>"
_SCANNERS: dict[tuple, Scanner] = {}


def scanner_for(rules: tuple[Signature, ...]) -> Scanner:
    """One scanner for each Python worker and list of rules."""
    return _SCANNERS.get(rules) or _SCANNERS.setdefault(rules, Scanner(list(rules)))


def scan(docs: DataFrame, rules: list[Signature] | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, n_words, n_base, first_word, last_word, base_labels, labels, score, spans); spans are byte ranges of the method's kept detections."""
    rules = signatures() if rules is None else rules
    key = tuple(rules)

    @F.arrow_udf(RESULT)
    def run(texts: pa.Array) -> pa.Array:
        scanner = scanner_for(key)
        rows = [r for _, _, data, off in tk.chunks(texts) for r in scanner.scan(data, off)]
        columns = list(zip(*rows, strict=True)) if rows else [[]] * 8
        spans = [[{"start": s, "end": e, "label": rule.label} for s, e, rule in kept] for kept in columns[7]]
        kinds = [pa.int64()] * 4 + [pa.string()] * 2 + [pa.float64(), pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64()), ("label", pa.string())]))]
        names = ["n_words", "n_base", "first_word", "last_word", "base_labels", "labels", "score", "spans"]
        return pa.StructArray.from_arrays([pa.array(c, k) for c, k in zip([*columns[:7], spans], kinds, strict=True)], names)

    return docs.select(F.col(id_col), run(F.col(text_col)).alias("r")).select(id_col, *(f"r.{c}" for c in ("n_words", "n_base", "first_word", "last_word", "base_labels", "labels", "score", "spans")))
