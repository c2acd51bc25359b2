"""License scans by patience alignment.

Words are runs of ASCII letters, digits, points and hyphens with outer points cut, A-Z lower-cased. Around each seed word of a template
a stretch of the text of up to twice the template is aligned with it: equal heads and tails are matched, words unique to both
are anchors, the longest increasing subsequence of their places keeps those in order, and each gap between anchors is
aligned in the same way. Coverage is the share of the template's words matched within a stretch; a template is
found at min_coverage (0.8) or more, unless a template of higher coverage is found in the same words.

Null and empty texts have no words and no license. Every row gives one row, repeated ones too, null ids too; an empty table gives none.
Extra columns are left out. Very long texts are scanned whole, in time that grows with their length and the seeds in them.
"""

from __future__ import annotations

import math
import re
from bisect import bisect_left
from collections import Counter

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import as_bytes, chunks, table
from .license_texts import TEMPLATES

WORD = re.compile(rb"[a-z0-9](?:[a-z0-9.-]*[a-z0-9])?")


def words(text: bytes) -> list[bytes]:
    return WORD.findall(text.lower())


def increasing(places: list[int]) -> list[int]:
    """Indexes of a longest increasing subsequence."""
    ends: list[int] = []
    tails: list[int] = []
    before = [-1] * len(places)
    for i, p in enumerate(places):
        k = bisect_left(ends, p)
        ends[k : k + 1] = [p]
        tails[k : k + 1] = [i]
        before[i] = tails[k - 1] if k else -1
    out, at = [], tails[-1] if tails else -1
    while at >= 0:
        out.append(at)
        at = before[at]
    return out[::-1]


def align(text: list[bytes], template: list[bytes]) -> list[tuple[int, int]]:
    """Matched (text, template) places, in order. Work left to do is kept on a stack, so depth is no matter."""
    pairs: list[tuple[int, int]] = []
    todo = [(0, len(text), 0, len(template))]
    while todo:
        a, b, c, d = todo.pop()
        while a < b and c < d and text[a] == template[c]:
            pairs.append((a, c))
            a, c = a + 1, c + 1
        while a < b and c < d and text[b - 1] == template[d - 1]:
            b, d = b - 1, d - 1
            pairs.append((b, d))
        if a == b or c == d:
            continue
        here, there = Counter(text[a:b]), Counter(template[c:d])
        at = {w: i for i, w in enumerate(text[a:b], a) if here[w] == 1}
        anchors = [(at[w], j) for j, w in enumerate(template[c:d], c) if there[w] == 1 and w in at]
        if not anchors:
            continue
        i, j = a, c
        for k in increasing([x for x, _ in anchors]):
            x, y = anchors[k]
            pairs.append((x, y))
            todo.append((i, x, j, y))
            i, j = x + 1, y + 1
        todo.append((i, b, j, d))
    return sorted(pairs)


class Scanner:
    """Finds templates at min_coverage or more.

    At that coverage no more than a certain number of a template's words are missing. Its seeds are its rarest words, so many that their
    places outnumber these: wherever it is found, seeds are left, and only stretches with as many of them as must be left are aligned.
    """

    def __init__(self, templates: dict[str, str] = TEMPLATES, min_coverage: float = 0.8):
        self.min_coverage = min_coverage
        self.templates = {name: w for name, t in templates.items() if (w := words(t.encode()))}
        shared = Counter(w for t in self.templates.values() for w in set(t))
        self.seeds: dict[bytes, list[tuple[str, list[int]]]] = {}
        self.left: dict[str, int] = {}
        for name, t in self.templates.items():
            missing = len(t) - math.ceil(min_coverage * len(t) - 1e-9)
            wanted, places = min(len(t), missing + max(1, (len(t) - missing) // 4)), 0
            for w in sorted(set(t), key=lambda w: (shared[w], -len(w), w)):
                if places >= wanted:
                    break
                at = [i for i, x in enumerate(t) if x == w]
                places += len(at)
                self.seeds.setdefault(w, []).append((name, at))
            self.left[name] = places - missing

    def scan(self, text: list[bytes]) -> dict[str, tuple[float, int, int]]:
        """Template -> (coverage, first word, last word) of its best stretch."""
        found: dict[str, tuple[float, int, int]] = {}
        if self.seeds.keys().isdisjoint(text):
            return found
        hits: dict[str, list[tuple[int, list[int]]]] = {}
        for i, w in enumerate(text):
            for name, at in self.seeds.get(w, ()):
                hits.setdefault(name, []).append((i, at))
        for name, own in hits.items():
            if len(own) >= self.left[name]:
                self._align(name, text, own, found)
        return {n: x for n, x in found.items() if not any(y[0] > x[0] and y[1] <= x[2] and x[1] <= y[2] for y in found.values())}

    def _align(self, name: str, text: list[bytes], hits: list[tuple[int, list[int]]], found: dict) -> None:
        """Aligns the stretches around hits, once for those whose starts lie close together."""
        template = self.templates[name]
        slack = max(1, len(template) // 2)
        near, tried, done = max(1, slack // 4), set(), -1
        places = [i for i, _ in hits]
        for i, at in hits:
            if i <= done:
                continue
            for k in at:
                if (i - k) // near in tried:
                    continue
                tried.add((i - k) // near)
                start, end = max(0, i - k - slack), i - k + len(template) + slack
                if bisect_left(places, end) - bisect_left(places, start) < self.left[name]:
                    continue
                pairs = align(text[start:end], template)
                coverage = len(pairs) / len(template)
                if coverage >= self.min_coverage - 1e-9:
                    done = start + pairs[-1][0]
                    if coverage > found.get(name, (0.0,))[0]:
                        found[name] = (coverage, start + pairs[0][0], done)


def read_templates(spark: SparkSession, path: str) -> dict[str, str]:
    """More templates, such as the texts of long licenses: name of file -> text, for a folder of at most some thousand files."""
    rows = spark.read.text(path, wholetext=True).select(F.element_at(F.split(F.input_file_name(), "/"), -1).alias("name"), "value").collect()
    return {r["name"]: r["value"] for r in rows}


def licenses(docs: DataFrame, min_coverage: float = 0.8, templates: dict[str, str] = TEMPLATES) -> DataFrame:
    """doc_id, n_words, licenses (all found, sorted, comma-joined), best (highest coverage, then the longest template, then name), coverage, first_word, last_word."""

    def run(batches):
        scanner = Scanner(templates, min_coverage)
        for batch in chunks(batches, 1):
            rows = []
            for text in as_bytes(batch.column(1)):
                own = words(text)
                found = scanner.scan(own)
                best = min(found, key=lambda n: (-found[n][0], -len(scanner.templates[n]), n), default=None)
                rows.append((len(own), ",".join(sorted(found)), best, *(found[best] if best else (0.0, None, None))))
            kinds = (pa.int64(), pa.string(), pa.string(), pa.float64(), pa.int64(), pa.int64())
            yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array([r[k] for r in rows], t) for k, t in enumerate(kinds))], names=["doc_id", "n_words", "licenses", "best", "coverage", "first_word", "last_word"])

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, n_words long, licenses string, best string, coverage double, first_word long, last_word long")


def op8_license_scan(spark, sf_dir: str) -> DataFrame:
    return licenses(table(spark, sf_dir, "documents"))
