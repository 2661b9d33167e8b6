"""URL rules as one bit-parallel wildcard automaton.

All glob patterns are laid out in one row of bits over several 64-bit words: a start bit for each
pattern and one bit for each literal. Reading a byte shifts the row by one and keeps the bits whose
literal is that byte; bits before a wildcard also keep themselves. One numpy step advances every
pattern over one byte of every url of a batch.

Globs are matched against host + path: ``?`` is one byte other than ``/``, ``*`` any number of those,
``**`` any number of any bytes. As a host holds no ``/``, the first ``/`` is where the path begins.
Named rules see the host and path as the contract cuts them; the method's own globs see the canonical
url: no user, port or trailing dot in the host, escapes of plain characters undone and slashes and
single dots folded in the path, and the path in lower case.

Nulls and urls without ``://`` have an empty host and path; they fit no rule and get the default
verdict. Rows are judged one by one, so repeated rows, ties and empty tables need no care.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from dirtyspj.llm import textkernel as tk
from dirtyspj.llm.shared import ascii_lower

_U = np.uint64
#: Bytes of state held at once.
STATE_BYTES = 1 << 24


@dataclass(frozen=True)
class Rule:
    """A verdict for urls that fit one of the globs. Named rules come before unnamed ones; among equals the longer wins."""

    globs: tuple[str, ...]
    verdict: str
    name: str | None = None

    @property
    def rank(self) -> tuple[bool, int]:
        return self.name is not None, len(self.name or self.globs[0])


def host_rule(host: str, path: str, verdict: str) -> Rule:
    """Fits the host and its subdomains where the path starts so."""
    return Rule((f"{host}{path}**", f"*.{host}{path}**"), verdict, f"{host}{path}")


#: The rules of the contract.
RULES = (
    host_rule("org", "/", "allow"),
    host_rule("example.org", "/es/", "block"),
    host_rule("example.org", "/en/1", "block"),
    host_rule("com", "/fr/", "allow"),
    host_rule("com", "/de/", "block"),
)
#: Globs of the method's own, all of which block, for urls that no named rule fits: hosts, then places that hold no text, then files that are none.
OWN_GLOBS = """
*spam-farm* *spam-farm*/** *cheap-pills* *cheap-pills*/** *casino*/** *-warez.*/** *.doubleclick.net/** ads.*/** adserver.*/** *.adserver.*/** tracker.*/** tracking.*/** pixel.*/** stats.*/pixel** *.xxx/** *porn*/** *-escorts.*/** *torrent*/** *crackz*/**
**/wp-login.php **/xmlrpc.php **/wp-admin/** **/wp-json/** **/cgi-bin/** **/phpmyadmin/** **/admin/login** **/user/login **/login **/logout **/signin **/signup **/register **/cart **/cart/** **/checkout/** **/basket **/my-account/** **/password/reset** **/oauth/** **/sso/** **/captcha** **/trackback/ **/feed/ **/print/ **/share/** **/calendar/????-??-?? **;jsessionid=**
**.jpg **.jpeg **.png **.gif **.webp **.svg **.ico **.bmp **.mp3 **.mp4 **.avi **.mov **.wav **.flv **.zip **.gz **.tgz **.rar **.7z **.exe **.dmg **.iso **.apk **.msi **.jar **.woff **.woff2 **.ttf **.css **.js
""".split()
EXTRA_RULES = tuple(Rule((g,), "block") for g in OWN_GLOBS)


class Automaton:
    """Masks for a list of globs; ``match`` runs all of them over all texts."""

    def __init__(self, globs: list[str]):
        bits: list[tuple[frozenset[int] | None, frozenset[int]]] = []  # literal bytes, bytes the bit survives
        starts, self.finals = [], []
        every, inner = frozenset(range(256)), frozenset(range(256)) - {ord("/")}
        for glob in globs:
            starts.append(len(bits))
            bits.append((None, frozenset()))
            data, i = glob.encode(), 0
            while i < len(data):
                if data[i] == ord("*"):
                    double = data[i : i + 2] == b"**"
                    bits[-1] = (bits[-1][0], bits[-1][1] | (every if double else inner))
                    i += 1 + double
                else:
                    bits.append((inner if data[i] == ord("?") else frozenset([data[i]]), frozenset()))
                    i += 1
            self.finals.append(len(bits) - 1)
        self.words = -(-len(bits) // 64)
        self.step, self.stay = np.zeros((256, self.words), _U), np.zeros((256, self.words), _U)
        self.start = np.zeros(self.words, _U)
        for k, (literal, survives) in enumerate(bits):
            word, bit = k // 64, _U(1 << k % 64)
            for table, members in ((self.step, literal or ()), (self.stay, survives)):
                table[list(members), word] |= bit
            if k in starts:
                self.start[word] |= bit

    def match(self, data: np.ndarray, off: np.ndarray) -> np.ndarray:
        """Whether each text (row) fits each glob (column)."""
        lengths = np.diff(off)
        order = np.argsort(-lengths, kind="stable")
        out = np.zeros((len(lengths), len(self.finals)), bool)
        width = max(1, STATE_BYTES // (8 * self.words))
        for lo in range(0, len(order), width):
            rows = order[lo : lo + width]
            state = np.tile(self.start, (len(rows), 1))
            longest_first = lengths[rows]
            for j in range(int(longest_first[0]) if len(rows) else 0):
                live = int(np.searchsorted(-longest_first, -j, "left"))
                now = state[:live]
                read = data[off[rows[:live]] + j]
                moved = now << _U(1)
                moved[:, 1:] |= now[:, :-1] >> _U(63)
                moved &= self.step[read]
                now &= self.stay[read]
                now |= moved
            for g, k in enumerate(self.finals):
                out[rows, g] = (state[:, k // 64] >> _U(k % 64) & _U(1)).astype(bool)
        return out


def host_of(url: Column) -> Column:
    """After the first ``://`` up to / ? # or the end, A-Z lower-cased; empty for null or no ``://``."""
    at = F.instr(url, "://")
    rest = F.when(at > 0, F.substr(url, at + 3)).otherwise(F.lit(""))
    return ascii_lower(F.coalesce(F.regexp_extract(rest, r"^[^/?#]*", 0), F.lit("")))


def path_of(url: Column) -> Column:
    """What follows the host up to ? # or the end."""
    at = F.instr(url, "://")
    rest = F.when(at > 0, F.substr(url, at + 3)).otherwise(F.lit(""))
    return F.coalesce(F.regexp_extract(rest, r"^[^/?#]*([^?#]*)", 1), F.lit(""))


def canonical(host: Column, path: Column) -> Column:
    """Host and path with their spellings folded."""
    plain = F.regexp_replace(F.regexp_replace(F.regexp_replace(host, "^.*@", ""), ":[0-9]*$", ""), r"\.+$", "")
    for code, char in ESCAPES:
        path = F.regexp_replace(path, f"(?i){code}", char)
    folded = F.regexp_replace(F.regexp_replace(F.regexp_replace(path, "/{2,}", "/"), r"(/\.)+/", "/"), r"/\.$", "/")
    return F.concat(plain, ascii_lower(folded))


#: Escapes of characters that need none.
ESCAPES = (("%2d", "-"), ("%2e", "."), ("%5f", "_"), ("%7e", "~"))


def judge(pages: DataFrame, rules=RULES, extra=EXTRA_RULES, default: str = "allow", id_col: str = "page_id", url_col: str = "url") -> DataFrame:
    """(id, host, path, rule, verdict, decided_by) for every url; decided_by is rule, glob or default."""
    ranked = sorted([*rules, *extra], key=lambda r: r.rank)
    sides = [[(g, k) for k, r in enumerate(ranked) if bool(r.name) == named for g in r.globs] for named in (True, False)]
    automata = [Automaton([g for g, _ in globs]) for globs in sides]

    @F.arrow_udf("struct<rule:string,verdict:string,decided_by:string>")
    def fit(given: pa.Array, folded: pa.Array) -> pa.Array:
        best = np.full(len(given), -1)
        for texts, globs, automaton in zip((given, folded), sides, automata, strict=True):
            for lo, hi, data, off in tk.chunks(texts) if globs else ():
                fits = automaton.match(data, off)
                for column, (_, k) in enumerate(globs):  # in ascending rank: the last that fits wins
                    best[lo:hi][fits[:, column]] = np.maximum(best[lo:hi][fits[:, column]], k)
        names = [r.name for r in ranked] + [None]
        verdicts = [r.verdict for r in ranked] + [default]
        by = ["rule" if r.name else "glob" for r in ranked] + ["default"]
        return pa.StructArray.from_arrays([pa.array([x[k] for k in best], pa.string()) for x in (names, verdicts, by)], ["rule", "verdict", "decided_by"])

    parts = pages.select(F.col(id_col), host_of(F.col(url_col)).alias("host"), path_of(F.col(url_col)).alias("path"))
    return parts.withColumn("fit", fit(F.concat("host", "path"), canonical(F.col("host"), F.col("path")))).select(id_col, "host", "path", "fit.rule", "fit.verdict", "fit.decided_by")
