"""URL filter: glob rules packed into multiword Shift-And masks, all simulated together over each canonical URL.

A rule is a glob over ``.host#path``: the host with A-Z lower-cased and a dot before it, then the path. Neither part can
hold ``#``, so a rule's ``#`` stands where the host ends. ``*`` is any run of bytes, ``?`` any one byte. Every glob has a
bit for each literal byte and one for its start; a state before ``*`` keeps its bit whatever byte comes. A batch of URLs
advances one byte at a time, with all states of all rules of all URLs in one matrix of 64-bit words.

The longest rule that fits a URL decides; where no site rule fits, the longest pattern rule does, else the URL is allowed.
Null URLs and URLs without ``://`` have an empty host and path, which no site rule fits; they are allowed. Rows that repeat get
equal results; URLs of any length are read whole. Columns of the input named like an output column are replaced.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from roadmend.llm.common import LOWER


@dataclass(frozen=True)
class Rule:
    name: str
    verdict: str
    glob: str


def site(verdict: str, name: str) -> Rule:
    """A rule for a host with its subdomains, and the paths that begin with the rule's."""
    host, _, path = name.partition("/")
    return Rule(name, verdict, f"*.{host}#/{path}*")


#: Site rules of the contract.
SITES = [site("allow", "com/"), site("block", "example.com/en/"), site("allow", "www.example.com/en/"), site("block", "net/es/"), site("block", "net/fr/")]
#: Fixed pattern rules of the method, for URLs that no site rule fits.
PATTERNS = [Rule(g, v, g) for v, g in [
    ("block", "*casino*"), ("block", "*cheap-pills*"), ("block", "*free-bets*"), ("block", "*spam-farm*"), ("block", "*ads-track*"), ("block", "*.adult-*"),
    ("block", "*#*/ads/*"), ("block", "*#*.exe"), ("block", "*#*/login*"), ("allow", "*.gov#*"), ("allow", "*.edu#*"),
]]


class ShiftAnd:
    """masks[byte], keep (states before a ``*``) and accept (last states), each of ``words`` 64-bit words."""

    def __init__(self, globs: list[str]) -> None:
        starts, keeps, ends, moves = [], [], [], []
        at = 0
        for glob in globs:
            starts.append(at)
            for c in glob.encode():
                if c == 42:
                    keeps.append(at)
                else:
                    at += 1
                    moves.append((at, c))
            ends.append(at)
            at += 1
        self.words = -(-at // 64) or 1
        self.start, self.keep, self.masks = np.zeros(self.words, np.uint64), np.zeros(self.words, np.uint64), np.zeros((256, self.words), np.uint64)
        for bits, into in ((starts, self.start), (keeps, self.keep)):
            for b in bits:
                into[b // 64] |= np.uint64(1 << b % 64)
        for b, c in moves:
            if c == 63:
                self.masks[:, b // 64] |= np.uint64(1 << b % 64)
            else:
                self.masks[c, b // 64] |= np.uint64(1 << b % 64)
        self.ends = np.array(ends)

    def run(self, texts: list[bytes]) -> np.ndarray:
        """fits[text, glob]"""
        length = np.array([len(t) for t in texts], np.int64)
        order = np.argsort(-length, kind="stable")
        first = np.concatenate([[0], np.cumsum(length)[:-1]]).astype(np.int64) if len(texts) else np.zeros(0, np.int64)
        flat = np.frombuffer(b"".join(texts), np.uint8)
        state = np.tile(self.start, (len(texts), 1))
        length, first, one, top = length[order], first[order], np.uint64(1), np.uint64(63)
        for k in range(int(length[0]) if len(texts) else 0):
            n = int(np.searchsorted(-length, -k, side="left"))  # texts with a byte at k come first
            d = state[:n]
            moved = d << one
            moved[:, 1:] |= d[:, :-1] >> top
            state[:n] = (moved & self.masks[flat[first[:n] + k]]) | (d & self.keep)
        out = np.empty((len(texts), len(self.ends)), bool)
        out[order] = (state[:, self.ends // 64] >> (self.ends % 64).astype(np.uint64)) & one
        return out


def parts(url: bytes) -> tuple[bytes, bytes]:
    _, found, rest = url.partition(b"://")
    if not found:
        return b"", b""
    at = min((i for i in map(rest.find, (b"/", b"?", b"#")) if i >= 0), default=len(rest))
    path = rest[at:]
    stop = min((i for i in map(path.find, (b"?", b"#")) if i >= 0), default=len(path))
    return rest[:at].translate(LOWER), path[:stop]


def judge(pages: DataFrame, *, id_col: str = "page_id", url_col: str = "url", sites: list[Rule] | None = None, patterns: list[Rule] | None = None) -> DataFrame:
    """One row per page: host, path, rule (the site rule that decided, else null), pattern (likewise) and verdict."""
    sites, patterns = SITES if sites is None else sites, PATTERNS if patterns is None else patterns
    rules = sorted(sites, key=lambda r: (-len(r.name), r.name)) + sorted(patterns, key=lambda r: (-len(r.glob), r.glob))
    auto = ShiftAnd([r.glob for r in rules])
    cut = len(sites)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            cells = [parts(u.as_py() or b"") for u in batch.column(1).cast(pa.large_binary())]
            fits = auto.run([b"." + h + b"#" + p for h, p in cells])
            known = np.array([bool(h or p) for h, p in cells], bool)
            names, by, verdicts = [], [], []
            for row, real in zip(fits, known, strict=True):
                site_hit, other = np.flatnonzero(row[:cut]), np.flatnonzero(row[cut:])
                hit = int(site_hit[0]) if real and len(site_hit) else cut + int(other[0]) if real and len(other) else None
                names.append(rules[hit].name if hit is not None and hit < cut else None)
                by.append(rules[hit].name if hit is not None and hit >= cut else None)
                verdicts.append("allow" if hit is None else rules[hit].verdict)
            text = pa.string()
            out = [batch.column(0), pa.array([h.decode() for h, _ in cells], text), pa.array([p.decode() for _, p in cells], text), pa.array(names, text), pa.array(by, text), pa.array(verdicts, text)]
            yield pa.RecordBatch.from_arrays(out, names=[id_col, "host", "path", "rule", "pattern", "verdict"])

    return pages.select(id_col, url_col).mapInArrow(run, f"`{id_col}` {pages.schema[id_col].dataType.simpleString()}, host string, path string, rule string, pattern string, verdict string")
