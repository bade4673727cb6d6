"""Personal data by fixed patterns and a semi-Markov conditional random field.

The base finds emails, IPv4 addresses, card and phone numbers by pattern and check. The model adds spans in other spellings: in
stretches around numbers and all spellings of emails it proposes candidate segments of at most LONGEST tokens, scores each whole span by
features of its shape, its checks and its neighbours, and a dynamic programme over the tokens picks the best set of segments
and types jointly; spans that overlap a base span are left out, so base spans stay as they are.

Weights are fitted by the conditional likelihood of segmentations on windows of at most TRAIN_DOCUMENTS documents (those of
smallest hash among documents that have digits or at-signs), with base spans as labels, on respelled copies of these windows, and on copies with harmless numbers added. Without such
windows the model adds nothing. Null text is empty. Offsets count code points. Repeated rows get equal results.
"""

from __future__ import annotations

import hashlib
import heapq
import math
import random
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

KINDS = ("email", "ip", "card", "phone")
TRAIN_DOCUMENTS = 400
TRAIN_WINDOWS = 600
EPOCHS = 6
LONGEST = 24
MARGIN = 32
#: A window that weights are fitted on is cut where it passes this many characters, so that work on very long runs of digits stays bounded.
WINDOW = 400

_DOMAIN = re.compile(r"@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]+)+")
_IP = re.compile(r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++")
_CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])++")
_PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
_HINT = re.compile(r"[0-9@]|[ \[(<{]dot[ \])>}]")
_TOKEN = re.compile(r"[A-Za-z]+|[0-9]+|[^A-Za-z0-9]", re.S)
_LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
_AT = r"(?:@|\s?[\[(<{]\s?(?:at|@)\s?[\])>}]\s?| at | @ )"
_HOST = r"[A-Za-z0-9-]++(?:(?:\.|\s?[\[(<{]\s?(?:dot|\.)\s?[\])>}]\s?| dot )[A-Za-z0-9-]++)+"
#: A local part starts with a letter or digit that none stands before, and isn't tried again at its other ends: long runs stay linear.
_LOOSE = re.compile(f"(?<![A-Za-z0-9])[A-Za-z0-9][A-Za-z0-9._%+-]*+{_AT}{_HOST}")
#: An at-sign in any spelling with a host after it, looked for at every place, as two may share a blank.
_AT_HOST = re.compile(f"(?={_AT}({_HOST}))")
_NUMERIC = re.compile(r"[+(]?[0-9][0-9\x20().\-/\[\]]*[0-9]")


def luhn(digits: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(digits)):
        d = ord(c) - 48
        total += d if i % 2 == 0 else d * 2 - 9 * (d > 4)
    return total % 10 == 0


def _octets(parts: list[str]) -> bool:
    return all(len(p.lstrip("0")) <= 3 and int(p.lstrip("0") or 0) <= 255 for p in parts)


def base_spans(text: str) -> list[tuple[int, int, int]]:
    """(start, kind index, end) of all base spans, by start, then kind."""
    out = []
    if "@" in text:
        done = 0
        for m in _DOMAIN.finditer(text):
            at = start = m.start()
            while start > done and text[start - 1] in _LOCAL:
                start -= 1
            if start < at:
                out.append((start, 0, m.end()))
                done = m.end()
    for m in _IP.finditer(text):
        if _octets(m.group().split(".")):
            out.append((m.start(), 1, m.end()))
    for m in _CARD.finditer(text):
        if m.end() - m.start() >= 14:
            digits = m.group().replace(" ", "").replace("-", "")
            if 14 <= len(digits) <= 19 and luhn(digits):
                out.append((m.start(), 2, m.end()))
    if "+" in text:
        for m in _PHONE.finditer(text):
            if 10 <= sum(c in "0123456789" for c in m.group()) <= 15:
                out.append((m.start(), 3, m.end()))
    return sorted(out)


def _sources(text: str) -> Iterator[tuple[int, int]]:
    """(start, end) of all that candidates() takes segments from: every spelling of an email, every run of numbers of 7 characters."""
    for m in _AT_HOST.finditer(text):
        start = m.start()
        while start > 0 and text[start - 1] in _LOCAL:
            start -= 1
        if start < m.start():
            yield start, m.end(1)
    for m in _NUMERIC.finditer(text):
        if m.end() - m.start() >= 7:
            yield m.span()


def stretches(text: str) -> Iterator[tuple[int, str]]:
    """The text around candidates with MARGIN characters on both sides, apart from each other, as (offset, text); none cuts a candidate."""
    low = high = 0
    for s, e in sorted(_sources(text)):
        if s - MARGIN > high:
            if high:
                yield low, text[low:high]
            low = max(0, s - MARGIN)
        high = max(high, e + MARGIN)
    if high:
        yield low, text[low:high]


def windows(text: str) -> Iterator[tuple[int, str]]:
    """Stretches around digits and at-signs to fit the weights on, apart from each other, as (offset, text)."""
    low = high = None
    for m in _HINT.finditer(text):
        s, e = max(0, m.start() - MARGIN), m.end() + MARGIN
        if low is not None and s <= high and e - low <= WINDOW:
            high = e
            continue
        if low is not None:
            yield low, text[low:high]
            s = max(s, high)
        low, high = s, e
    if low is not None and low < len(text):
        yield low, text[low:high]


def _shape(kind: int, text: str, s: int, e: int) -> list[str]:
    span = text[s:e]
    digits = "".join(c for c in span if "0" <= c <= "9")
    groups = re.findall(r"[0-9]+", span)
    left, right = text[s - 1 : s], text[e : e + 1]
    before = re.findall(r"[A-Za-z]+", text[max(0, s - 16) : s])
    out = [
        "bias", f"n={min(len(digits), 20)}", f"groups={min(len(groups), 6)}", f"plus={span[0] == '+'}", f"paren={'(' in span}", f"at={span.count('@')}", f"spelt={bool(re.search(r'\bat\b', span))}",
        f"luhn={len(digits) >= 12 and luhn(digits)}", f"quad={len(groups) == 4 and _octets(groups)}", f"dots={min(span.count('.'), 4)}", f"alpha={any(c.isalpha() for c in span)}",
        f"left={'d' if left.isdigit() else 'a' if left.isalpha() else left in ('', ' ') or left == chr(10) or 'p'}", f"right={'d' if right.isdigit() else 'a' if right.isalpha() else right in ('', ' ') or right == chr(10) or 'p'}",
        f"sep={''.join(sorted(set(c for c in span if c in ' -./()')))}", f"widest={max(map(len, groups), default=0)}",
        f"outer={bool(re.match(r'[ .-]?[0-9+]', text[e : e + 2])) or bool(re.search(r'[0-9+][ .-]?$', text[max(0, s - 2) : s]))}",
    ]
    if before:
        out.append(f"word={before[-1].lower()[:8]}" if before[-1].lower() in _CUES else "word=other")
    return [f"{KINDS[kind]}:{x}" for x in out]


_CUES = {"tel", "phone", "call", "fax", "mobile", "card", "visa", "number", "mail", "email", "contact", "ip", "host", "server", "version", "id", "order", "isbn"}


Segment = tuple[int, int, int, int, int]


def segments(text: str, gold: set | tuple = ()) -> tuple[int, Iterator[Segment]]:
    """Number of tokens; in order (first token, end token, kind, start, end) of every segment worth a score, not held at once."""
    ends = [m.end() for m in _TOKEN.finditer(text)]
    starts = [0, *ends[:-1]]
    first, last = {s: i for i, s in enumerate(starts)}, {e: i + 1 for i, e in enumerate(ends)}
    whole = {(first[s], last[e], k, s, e) for s, k, e in gold if s in first and e in last}
    for m in _LOOSE.finditer(text):
        if m.start() in first and m.end() in last and last[m.end()] - first[m.start()] <= LONGEST:
            whole.add((first[m.start()], last[m.end()], 0, m.start(), m.end()))

    def numeric() -> Iterator[Segment]:
        for m in _NUMERIC.finditer(text):
            if m.end() - m.start() < 7 or m.start() not in first or m.end() not in last:
                continue
            j0 = last[m.end()]
            for i in range(first[m.start()], j0):
                s = starts[i]
                if text[s] not in "+(0123456789":
                    continue
                for j in range(i + 1, min(i + LONGEST, j0) + 1):
                    e = ends[j - 1]
                    if e - s > 19 + LONGEST:  # over 19 digits, as all other tokens here are single characters
                        break
                    if text[e - 1] not in "0123456789":
                        continue
                    n = sum(c in "0123456789" for c in text[s:e])
                    if n < 4 or n > 19:
                        continue
                    if text.count(".", s, e) == 3 and n <= 12:
                        yield i, j, 1, s, e
                    if n >= 12:
                        yield i, j, 2, s, e
                    if 7 <= n <= 15:
                        yield i, j, 3, s, e

    return len(ends), heapq.merge(sorted(whole), numeric())


def candidates(text: str, gold: set | tuple = ()) -> tuple[int, list[Segment]]:
    """As segments, in a list and each once."""
    n, found = segments(text, gold)
    return n, sorted(set(found))


Weights = dict[str, float]


def decoded(text: str, weights: Weights) -> list[tuple[int, int, int]]:
    """(start, kind, end) of the best segmentation of a window; plain tokens score 0."""
    n, found = segments(text)
    c = next(found, None)
    by_end: dict[int, list] = {}
    best, back = [0.0] * (n + 1), [None] * (n + 1)
    for j in range(n + 1):
        best[j] = best[j - 1] if j else 0.0
        for score, x in by_end.pop(j, ()):
            if score > best[j] + 1e-12:
                best[j], back[j] = score, x
        while c is not None and c[0] == j:
            by_end.setdefault(c[1], []).append((best[j] + sum(weights.get(f, 0.0) for f in _shape(c[2], text, c[3], c[4])), c))
            c = next(found, None)
    out, j = [], n
    while j > 0:
        if back[j] is None:
            j -= 1
        else:
            out.append((back[j][3], back[j][2], back[j][4]))
            j = back[j][0]
    return out[::-1]


def _expectations(n: int, scored: list[tuple[tuple, float]]) -> list[float]:
    """The probability of each segment under the field, by sums over all segmentations both ways."""

    def plus(a: float, b: float) -> float:
        top = max(a, b)
        return top + math.log1p(math.exp(-abs(a - b))) if top > -1e300 else top

    into: dict[int, list] = {}
    out_of: dict[int, list] = {}
    for c, s in scored:
        into.setdefault(c[1], []).append((c[0], s))
        out_of.setdefault(c[0], []).append((c[1], s))
    ahead, behind = [0.0] * (n + 1), [0.0] * (n + 1)
    for j in range(1, n + 1):
        ahead[j] = ahead[j - 1]
        for i, s in into.get(j, ()):
            ahead[j] = plus(ahead[j], ahead[i] + s)
    for i in range(n - 1, -1, -1):
        behind[i] = behind[i + 1]
        for j, s in out_of.get(i, ()):
            behind[i] = plus(behind[i], behind[j] + s)
    return [math.exp(min(0.0, ahead[c[0]] + s + behind[c[1]] - ahead[n])) for c, s in scored]


def _respelt(text: str, gold: list[tuple[int, int, int]], rng: random.Random) -> tuple[str, list[tuple[int, int, int]]]:
    """A copy in which found emails and phones are written otherwise."""
    out, marks, at = "", [], 0
    for s, k, e in gold:
        if s < at:
            continue
        out += text[at:s]
        span = text[s:e]
        if k == 0:
            a, d = rng.choice([(" at ", " dot "), (" [at] ", " [dot] "), ("[at]", "."), (" (at) ", ".")])
            name, _, host = span.partition("@")
            span = name + a + host.replace(".", d)
        elif k == 3:
            span = rng.choice([span[1:], "(" + span.split("(", 1)[1] if "(" in span else span[1:], re.sub("[ ().]+", "-", span[1:]).strip("-")])
        marks.append((len(out), k, len(out) + len(span)))
        out += span
        at = e
    return out + text[at:], marks


def _harmless(rng: random.Random) -> str:
    """Numbers that are no one's: dates, versions, decimals, counts, hexadecimal keys."""
    d = lambda n: "".join(rng.choice("0123456789") for _ in range(n))
    kind = rng.randrange(6)
    if kind == 0:
        return f"{rng.randint(1, 28)}{(c := rng.choice('./-'))}{rng.randint(1, 12)}{c}{rng.randint(1900, 2030)}"
    if kind == 1:
        return f"{rng.randint(1900, 2030)}-{rng.randint(10, 12)}-{rng.randint(10, 28)} {rng.randint(10, 23)}:{rng.randint(10, 59)}"
    if kind == 2:
        return f"{d(1)}.{d(8)}"
    if kind == 3:
        return f"no {d(rng.randint(4, 9))}"
    if kind == 4:
        return "".join(rng.choice("abcdef") * rng.randint(0, 1) + d(rng.randint(1, 13)) + rng.choice("abcdef") for _ in range(4))
    return " ".join(str(rng.randint(1900, 2030)) for _ in range(rng.randint(2, 4)))


def fitted(samples: list[str]) -> Weights:
    """Weights by stochastic ascent of the conditional log-likelihood, in a fixed order."""
    rng, data = random.Random(10), []
    for text in samples[:TRAIN_WINDOWS]:
        gold: list[tuple[int, int, int]] = []
        for g in sorted(base_spans(text), key=lambda g: (g[0] - g[2], g[1])):  # of overlapping ones the longer
            if not any(o[0] < g[2] and g[0] < o[2] for o in gold):
                gold.append(g)
        gold.sort()
        data.append((text, gold))
        data.append((f"{text} {_harmless(rng)} {_harmless(rng)} ", gold))
        if gold:
            data.append(_respelt(text, gold, rng))
    ready = []
    for text, gold in data:
        n, found = candidates(text, tuple(gold))
        if found:
            ready.append((n, found, [_shape(c[2], text, c[3], c[4]) for c in found], {(s, k, e) for s, k, e in gold}))
    weights: Weights = {}
    seen: dict[str, float] = {}
    for _ in range(EPOCHS):
        rng.shuffle(ready)
        for n, found, shapes, gold in ready:
            scored = [(c, sum(weights.get(f, 0.0) for f in fs)) for c, fs in zip(found, shapes, strict=True)]
            step: dict[str, float] = {}
            for (c, _), fs, p in zip(scored, shapes, _expectations(n, scored), strict=True):
                g = ((c[3], c[2], c[4]) in gold) - p
                if abs(g) > 1e-6:
                    for f in fs:
                        step[f] = step.get(f, 0.0) + g
            for f, g in step.items():
                g -= 1e-3 * weights.get(f, 0.0)
                seen[f] = seen.get(f, 1.0) + g * g
                weights[f] = weights.get(f, 0.0) + 0.5 * g / math.sqrt(seen[f])
    return weights


def all_spans(text: str, weights: Weights) -> tuple[list, list]:
    """Base spans, and base spans with those that the model adds."""
    base = base_spans(text)
    more = list(base)
    for offset, part in stretches(text) if weights else ():
        for s, k, e in decoded(part, weights):
            s, e = s + offset, e + offset
            if not any(x < e and s < y for x, _, y in more):
                more.append((s, k, e))
    return base, sorted(more)


def _window_rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        yield pa.RecordBatch.from_arrays([pa.array([w for t in batch.column("text") for _, w in windows(t.as_py())], pa.string())], names=["part"])


def trained(docs: DataFrame) -> Weights:
    hashed = docs.select("text", F.xxhash64("text").alias("h"))
    # where there are very many documents only a share of hashes is looked at, so that what meets in one task stays bounded
    share = max(1, docs.count() // (100 * TRAIN_DOCUMENTS))
    sample = hashed.where(F.pmod("h", F.lit(share)) == 0).where("text RLIKE '[0-9@]'").sort("h", "text").limit(TRAIN_DOCUMENTS)
    parts = sample.mapInArrow(_window_rows, "part string").select("part", F.xxhash64("part").alias("h")).distinct().sort("h", "part").limit(TRAIN_WINDOWS)
    return fitted([r[0] for r in parts.collect()])


def text_of(spans: list[tuple[int, int, int]]) -> str:
    return ",".join(f"{KINDS[k]}:{s}:{e}" for s, k, e in spans)


def find(docs: DataFrame, weights: Weights | None = None) -> DataFrame:
    """(doc_id, text) -> doc_id, n_email, n_ip, n_card, n_phone, base, spans; the model is fitted on docs where no weights are given."""
    weights = trained(docs) if weights is None else weights
    held = docs.sparkSession.sparkContext.broadcast(weights)
    kinds = [pa.int64()] * 4 + [pa.string()] * 2

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = []
            for t in batch.column("text"):
                base, more = all_spans(t.as_py() or "", held.value)
                rows.append((*(sum(k == i for _, k, _ in base) for i in range(4)), text_of(base), text_of(more)))
            cols = list(zip(*rows, strict=True)) or [()] * 6
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), *[pa.array(c, k) for c, k in zip(cols, kinds, strict=True)]], names=["doc_id", "n_email", "n_ip", "n_card", "n_phone", "base", "spans"])

    kept = docs.select("doc_id", "text")
    return kept.mapInArrow(run, f"doc_id {dict(kept.dtypes)['doc_id']}, n_email long, n_ip long, n_card long, n_phone long, base string, spans string")


def sha(text: str) -> str:
    return hashlib.sha256(text.encode()).hexdigest()


def op10_pii(spark, sf_dir: str) -> DataFrame:
    from chainrelay.llm.common import table

    found = find(table(spark, sf_dir, "documents"))
    return found.select("doc_id", "n_email", "n_ip", "n_card", "n_phone", F.sha2("base", 256).alias("base_sha256"), "spans")
