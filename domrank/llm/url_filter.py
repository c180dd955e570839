"""URL filters: all glob rules simulated at once by a bit-parallel Shift-And automaton.

A pattern is literal bytes, `*` (any run without a slash), `**` (any run) and `?` (one byte but a slash). Each literal is
a bit, each pattern has a start bit before them; all bits are packed into 64-bit words. Reading byte c takes
D to (D << 1 & B[c]) | (D & S[c]), B the bits whose literal is c, S the bits on which a wildcard may stay. The words of
many URLs move in step as one numpy array; URLs that have ended drop out. Patterns lie in order of falling rule length,
so the lowest accepting bit is the longest rule.

A domain rule (host, path) is two patterns over host + path: the host itself, and `*.` before it; a host has no slash,
so its `*` can't leave it.

Defined results: a null url, or one without `://`, has empty host and path and no rule; no rule: the default verdict
`allow`; equal urls give equal verdicts; an empty table gives an empty result.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import text_bytes

RULES = (("allow", "com", "/"), ("block", "example.com", "/en/"), ("allow", "www.example.com", "/en/"), ("block", "net", "/es/"), ("block", "net", "/fr/"))
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def url_parts(url: Column) -> tuple[Column, Column]:
    """(host, path) columns of a url column."""
    at = F.instr(url, "://")
    rest = F.when(F.coalesce(at, F.lit(0)) > 0, F.substring(url, at + 3, F.length(url))).otherwise(F.lit(""))
    raw = F.regexp_extract(rest, r"^[^/?#]*", 0)
    path = F.regexp_extract(F.substring(rest, F.length(raw) + 1, F.length(rest)), r"^[^?#]*", 0)
    return F.translate(raw, UPPER, LOWER), path


def tokens(glob: str) -> list[bytes | str]:
    out: list[bytes | str] = []
    data, i = glob, 0
    while i < len(data):
        if data[i] == "*":
            wide = data[i : i + 2] == "**"
            out.append("**" if wide else "*")
            i += 1 + wide
        elif data[i] == "?":
            out.append("?")
            i += 1
        else:
            out.extend(bytes([b]) for b in data[i].encode())
            i += 1
    return out


class Automaton:
    """Shift-And masks of many globs; `first(texts)` gives the index of the first glob in order that fits a whole text, or -1."""

    def __init__(self, globs: list[str]):
        moves, stays, self.owner = [[] for _ in range(256)], [[] for _ in range(256)], []
        starts, finals, bit = [], [], 0
        for k, glob in enumerate(globs):
            starts.append(bit)
            for t in tokens(glob):
                if t in ("*", "**"):
                    for c in range(256):
                        if t == "**" or c != 0x2F:
                            stays[c].append(bit)
                else:
                    bit += 1
                    for c in [t[0]] if isinstance(t, bytes) else [c for c in range(256) if c != 0x2F]:
                        moves[c].append(bit)
            finals.append(bit)
            bit += 1
        self.words = max(1, -(-bit // 64))
        self.final_owner = {b: k for k, b in enumerate(finals)}
        self.start, self.final = self._mask(starts), self._mask(finals)
        self.move, self.stay = np.array([self._mask(x) for x in moves]), np.array([self._mask(x) for x in stays])

    def _mask(self, bits: list[int]) -> np.ndarray:
        out = np.zeros(self.words, np.uint64)
        for b in bits:
            out[b // 64] |= np.uint64(1 << b % 64)
        return out

    def first(self, flat: np.ndarray, offsets: np.ndarray) -> np.ndarray:
        sizes = np.diff(offsets)
        order = np.argsort(-sizes, kind="stable")
        state = np.repeat(self.start[None], len(sizes), 0)
        begin, live, one, top = offsets[:-1][order], len(order), np.uint64(1), np.uint64(63)
        falling = -sizes[order]
        for t in range(int(sizes.max()) if len(sizes) else 0):
            live = int(np.searchsorted(falling, -t, "left"))
            d, c = state[:live], flat[begin[:live] + t]
            moved = d << one
            moved[:, 1:] |= d[:, :-1] >> top
            state[:live] = moved & self.move[c] | d & self.stay[c]
        out = np.full(len(sizes), -1, np.int64)
        hits = state & self.final
        for row in np.flatnonzero(hits.any(axis=1)):
            w = int(np.flatnonzero(hits[row])[0])
            word = int(hits[row, w])
            out[order[row]] = self.final_owner[w * 64 + (word & -word).bit_length() - 1]
        return out


def domain_globs(rules) -> tuple[list[str], list[tuple[str, str]]]:
    """Globs in order of falling rule length, and (rule, verdict) of each."""
    globs, of = [], []
    for verdict, host, path in sorted(rules, key=lambda r: -len(r[1] + r[2])):
        for glob in (f"{host}{path}**", f"*.{host}{path}**"):
            globs.append(glob)
            of.append((host + path, verdict))
    return globs, of


def judged(pages: DataFrame, rules=RULES, default: str = "allow") -> DataFrame:
    """(page_id, host, path, rule, verdict) of every row by its url."""
    globs, of = domain_globs(rules)

    def run(batches):
        machine = Automaton(globs)
        for batch in batches:
            text = pa.compute.binary_join_element_wise(batch.column(1), batch.column(2), "")
            best = machine.first(*text_bytes(text))
            rule, verdict = [of[k][0] if k >= 0 else None for k in best], [of[k][1] if k >= 0 else default for k in best]
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(rule, pa.string()), pa.array(verdict, pa.string())], names=["page_id", "host", "path", "rule", "verdict"])

    host, path = url_parts(F.col("url"))
    return pages.select(F.col("page_id").cast("long").alias("page_id"), host.alias("host"), path.alias("path")).mapInArrow(run, "page_id long, host string, path string, rule string, verdict string")


def op9_url_filter(spark, sf_dir: str) -> DataFrame:
    return judged(spark.read.parquet(f"{sf_dir}/pages.parquet"))


OP9_SQL = f"""
WITH cut AS (SELECT page_id, CASE WHEN strpos(url, '://') > 0 THEN substr(url, strpos(url, '://') + 3) ELSE '' END AS rest FROM pages),
parts AS (SELECT page_id, regexp_extract(rest, '^[^/?#]*') AS raw, rest FROM cut),
named AS (SELECT page_id, translate(raw, '{UPPER}', '{LOWER}') AS host, regexp_extract(substr(rest, length(raw) + 1), '^[^?#]*') AS path FROM parts),
rules(verdict, rule_host, rule_path) AS (VALUES {", ".join(f"('{v}', '{h}', '{p}')" for v, h, p in RULES)}),
fits AS (SELECT page_id, rule_host || rule_path AS rule, verdict FROM named JOIN rules ON (host = rule_host OR ends_with(host, '.' || rule_host)) AND starts_with(path, rule_path)),
best AS (SELECT page_id, max_by(rule, length(rule)) AS rule, max_by(verdict, length(rule)) AS verdict FROM fits GROUP BY page_id)
SELECT n.page_id, n.host, n.path, b.rule, coalesce(b.verdict, 'allow') AS verdict FROM named n LEFT JOIN best b ON n.page_id = b.page_id
"""
