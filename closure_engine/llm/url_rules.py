"""URL filters by a bit-parallel wildcard automaton.

Glob rules over the canonical URL (host and path) are packed into one multiword Shift-And
machine: every pattern is a run of states, one bit each.  Reading a byte moves all states of
all patterns at once, ``((D & step[byte]) << 1) | (D & stay[byte])``; ``stay`` holds the
states whose next sign is a wildcard that takes the byte.  A batch of URLs is advanced
together, longest first, so that finished ones drop out; the rest of an extremely long URL
is read by the same masks as Python integers.

Globs: ``*`` any run without a slash, ``**`` any run, ``?`` one byte other than a slash.

Host: what follows the first ``://`` up to ``/``, ``?``, ``#`` or the end, A-Z lower-cased;
path: what follows up to ``?``, ``#`` or the end.  Null URLs and those without ``://`` have
neither.  A host rule such as ``example.org/es/`` means the host, any subdomain, and paths
that start with ``/es/``.  The longest matching host rule decides; else the longest
matching glob rule; else the default.  Repeated rows are judged alike.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from closure_engine.shipping import ship_package

from .textkit import buffers, settled

VECTOR_STEPS = 2048


@dataclass(frozen=True)
class Rule:
    """``verdict`` for URLs that match one of ``globs``; the highest (tier, length of name) decides."""

    name: str
    verdict: str
    globs: tuple[str, ...]
    tier: int = 0


def host_rule(name: str, verdict: str) -> Rule:
    return Rule(name, verdict, (f"{name}**", f"*.{name}**"), 1)


def glob_rule(glob: str, verdict: str) -> Rule:
    return Rule(glob, verdict, (glob,))


class Automaton:
    """Shift-And masks of many globs; ``owner[i]`` is the rule of the i-th accepting bit."""

    def __init__(self, rules: list[Rule]):
        self.rules = rules
        step, stay, start, self.accept, self.owner = [0] * 256, [0] * 256, 0, [], []
        no_slash = [b for b in range(256) if b != 47]
        bit = 0
        for number, rule in enumerate(rules):
            for glob in rule.globs:
                start |= 1 << bit
                text, k = glob.encode(), 0
                while k < len(text):
                    if text[k] == 42:
                        wide = text[k + 1 : k + 2] == b"*"
                        for b in range(256) if wide else no_slash:
                            stay[b] |= 1 << bit
                        k += 1 + wide
                        continue
                    for b in no_slash if text[k] == 63 else [text[k]]:
                        step[b] |= 1 << bit
                    bit += 1
                    k += 1
                self.accept.append(bit)
                self.owner.append(number)
                bit += 1
        self.step, self.stay, self.start = step, stay, start
        self.words = max(1, -(-bit // 64))
        cut = lambda x: np.array([(x >> (64 * w)) & 0xFFFFFFFFFFFFFFFF for w in range(self.words)], dtype=np.uint64)
        self.step_words = np.stack([cut(x) for x in step], axis=1)
        self.stay_words = np.stack([cut(x) for x in stay], axis=1)
        self.start_words = cut(start)

    def read(self, raw: np.ndarray, offsets: np.ndarray) -> np.ndarray:
        """Boolean matrix (texts, rules): which rules match the whole text."""
        size = np.diff(offsets)
        order = np.argsort(-size, kind="stable")
        left, begin = size[order], offsets[:-1][order]
        state = np.repeat(self.start_words[:, None], len(size), axis=1)
        longest = int(left[0]) if len(left) else 0
        for k in range(min(longest, VECTOR_STEPS)):
            n = int(np.searchsorted(-left, -k, side="left"))
            byte = raw[begin[:n] + k]
            d = state[:, :n]
            moved = d & self.step_words[:, byte]
            after = moved << np.uint64(1)
            after[1:] |= moved[:-1] >> np.uint64(63)
            state[:, :n] = after | (d & self.stay_words[:, byte])
        for i in np.flatnonzero(left > VECTOR_STEPS):
            d = sum(int(w) << (64 * k) for k, w in enumerate(state[:, i]))
            for b in raw[begin[i] + VECTOR_STEPS : begin[i] + left[i]].tobytes():
                d = ((d & self.step[b]) << 1) | (d & self.stay[b])
            state[:, i] = [(d >> (64 * w)) & 0xFFFFFFFFFFFFFFFF for w in range(self.words)]
        out = np.zeros((len(size), len(self.rules)), dtype=bool)
        for bit, rule in zip(self.accept, self.owner, strict=True):
            out[order, rule] |= (state[bit >> 6] >> np.uint64(bit & 63)) & np.uint64(1) > 0
        return out


def judge_urls(pages: DataFrame, rules: list[Rule], default: str = "allow", url: str = "url", keep: tuple[str, ...] = ("page_id",)) -> DataFrame:
    """Columns ``keep`` and host, path, rule (name of the deciding host rule, else null), matched (all rule names), verdict."""
    ship_package(pages.sparkSession)
    names, verdicts = [r.name for r in rules], [r.verdict for r in rules]
    best_first = sorted(range(len(rules)), key=lambda i: (-rules[i].tier, -len(names[i].encode()), i))
    kept = list(keep)
    machine = Automaton(rules)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            raw, offsets = buffers(batch.column("__whole"))
            hit = machine.read(raw, offsets)
            best = np.full(len(hit), -1)
            for i in reversed(best_first):
                best[hit[:, i]] = i
            rule = [names[b] if b >= 0 and rules[b].tier else None for b in best]
            verdict = [verdicts[b] if b >= 0 else default for b in best]
            matched = [[names[i] for i in np.flatnonzero(row)] for row in hit]
            yield pa.RecordBatch.from_arrays(
                [*(batch.column(c) for c in (*kept, "host", "path")), pa.array(rule, pa.string()), pa.array(matched, pa.list_(pa.string())), pa.array(verdict, pa.string())],
                [*kept, "host", "path", "rule", "matched", "verdict"],
            )

    address = F.coalesce(F.col(url).cast("string"), F.lit(""))
    host = F.translate(F.regexp_extract(address, r"(?s)^.*?://([^/?#]*)", 1), "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    path = F.regexp_extract(address, r"(?s)^.*?://[^/?#]*([^?#]*)", 1)
    rows = pages.select(*kept, host.alias("host"), path.alias("path")).withColumn("__whole", F.concat("host", "path"))
    fields = [*(rows.schema[c] for c in kept), *(T.StructField(c, T.StringType()) for c in ("host", "path", "rule")), T.StructField("matched", T.ArrayType(T.StringType())), T.StructField("verdict", T.StringType())]
    return rows.mapInArrow(settled(run), T.StructType(fields))


#: fixed values: host rules of the registered query
HOST_RULES = [
    host_rule("org/", "allow"),
    host_rule("example.org/es/", "block"),
    host_rule("example.org/en/1", "block"),
    host_rule("com/fr/", "allow"),
    host_rule("com/de/", "block"),
]
#: fixed values: glob rules for what no host rule decides
GLOB_RULES = [glob_rule(g, "block") for g in ("", "/**", "*spam*/**", "*pills*/**", "*casino*/**", "*spam*", "*pills*", "*casino*", "**/login/**", "**/cart/**")]
