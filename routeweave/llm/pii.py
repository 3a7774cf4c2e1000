"""Personal data in texts: fixed base patterns plus spans added by weak supervision.

Base spans (email, ip, card, phone) follow fixed rules and always stay. Wider candidates of other kinds (secret, ssn, iban, localphone,
person) are judged by labelers of three families: strict patterns, gazetteers, and what stands before the span (its words, an assignment). Their votes are counted by pattern over all documents;
expectation-maximisation turns the counts into the reliability of each labeler and a posterior for each pattern of votes; a logistic span classifier is then trained on those
posteriors, with EXAMPLES spans at most for each kind and pattern of votes (weighted by the pattern's full count), and decides which candidates become spans.

Defined results: null and empty text have no span; repeated rows are judged each for itself; positions are code points, ends
exclusive; candidates that overlap a base span or a candidate of an earlier kind are dropped; extra columns are ignored by find() and kept by mask(); a table without candidates adds none; an empty table gives no rows.
The work on a text is linear in its length but for sorting its spans.
"""

from __future__ import annotations


import math
import re
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from routeweave.llm.common import map_arrow, materialize

BASE = ("email", "ip", "card", "phone")
ADDED = ("secret", "ssn", "iban", "localphone", "person")
EXAMPLES = 64
BUCKETS = 256
CONTEXT = 40

# The base patterns. An email starts where the run of its first part's letters starts, so only places with @ are tried.
EMAIL_TAIL = re.compile(r"@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
EMAIL_HEAD = re.compile(r"[A-Za-z0-9._%+-]*\Z")
HEAD_LETTERS = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
IP = re.compile(r"(?<![0-9])[0-9]++(?:\.[0-9]++){3}")
CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])+")
PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")

# Candidates of the other kinds and the strict form of each.
WIDE = {
    "secret": re.compile(r"(?<![A-Za-z0-9_+/-])[A-Za-z0-9_+/-]{16,}+={0,2}"),
    "ssn": re.compile(r"(?<![0-9-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9-])"),
    "iban": re.compile(r"(?<![A-Za-z0-9])[A-Z]{2}[0-9]{2}[A-Z0-9]{11,30}(?![A-Za-z0-9])"),
    "localphone": re.compile(r"(?<![0-9+])(?:\([0-9]{3}\)[ ]?|[0-9]{3}[ .-])[0-9]{3}[ .-][0-9]{4}(?![0-9])"),
    "person": re.compile(r"\b(?:Mr|Mrs|Ms|Dr|Prof)\.? [A-Z][a-z]+(?: [A-Z][a-z]+)?"),
}
STRICT = {
    "secret": re.compile(r"AKIA[0-9A-Z]{16}|(?:sk|pk|ghp|gho|xox[bp])[_-].*|eyJ.*|[0-9a-f]{32}|[0-9a-f]{40}|[0-9a-f]{64}|[0-9A-F]{32}|[0-9A-F]{40}|[0-9A-F]{64}|(?=.*[a-z])(?=.*[A-Z])(?=.*[0-9])[A-Za-z0-9+/_-]{20,}={0,2}"),
    "ssn": re.compile(r"(?!000|666|9)[0-9]{3}-(?!00)[0-9]{2}-(?!0000)[0-9]{4}"),
    "iban": re.compile(r"[A-Z]{2}[0-9]{2}[A-Z0-9]{11,30}"),
    "localphone": re.compile(r"\(?[2-9][0-9]{2}\)?[ .-]?[2-9][0-9]{2}[ .-][0-9]{4}"),
    "person": re.compile(r"(?:Mr|Mrs|Ms|Dr|Prof)\. [A-Z][a-z]{2,}(?: [A-Z][a-z]{2,})?"),
}

# A value that something is set to, and names of things that are set to secrets.
ASSIGNED = re.compile(r"""[=:][ \t]{0,3}["']?([^\s"',;]{8,128})""")
SETTING = re.compile(r"""(?:key|token|secret|password|passwd|pwd|credential|auth)s?["']?[ \t]{0,3}\Z""", re.I)
BEFORE_VALUE = re.compile(r"""[=:][ \t]{0,3}["']?\Z""")
PIECES = re.compile(r"[A-Za-z]+")

# Gazetteers.
IBAN_COUNTRIES = frozenset("AT BE BG CH CY CZ DE DK EE ES FI FR GB GR HR HU IE IT LT LU LV MT NL NO PL PT RO SE SI SK".split())
FIRST_NAMES = frozenset("anna anne carlos david elena emma hans james jean john juan julia laura louis luis maria marie martin mary michael paul peter robert sarah thomas".split())
SECRET_HEADS = ("AKIA", "ASIA", "sk_", "sk-", "pk_", "ghp_", "gho_", "xox", "eyJ")
AREA_WORDS = frozenset("200 201 202 203 205 212 213 215 301 303 305 310 312 404 415 503 510 555 602 617 702 713 800 888".split())
CONTEXT_WORDS = {
    "secret": ("key", "token", "secret", "password", "credential", "password", "passwd", "pwd", "auth", "aws", "api"),
    "ssn": ("ssn", "social", "security"),
    "iban": ("iban", "account", "konto", "compte", "cuenta", "bank"),
    "localphone": ("phone", "call", "tel", "mobile", "fax", "contact"),
    "person": ("name", "by", "from", "contact", "dear", "signed"),
}
AGAINST_WORDS = ("order", "item", "no.", "part", "serial", "version", "isbn", "sku", "page", "commit", "sha1", "sha256", "md5", "checksum", "http")
LABELERS = ("strict", "gazetteer", "context", "against", "check", "assigned")


def luhn(digits: str) -> bool:
    total = 0
    for i, d in enumerate(reversed(digits)):
        x = int(d)
        if i % 2:
            x = x * 2 - 9 * (x > 4)
        total += x
    return total % 10 == 0


def _digits(s: str) -> str:
    return "".join(c for c in s if "0" <= c <= "9")


def emails(text: str) -> list[tuple[int, int]]:
    out, done, at = [], 0, text.find("@")
    while at >= 0:
        start = at
        while start > done and text[start - 1] in HEAD_LETTERS:
            start -= 1
        if start < at and (m := EMAIL_TAIL.match(text, at)):
            out.append((start, m.end()))
            done = m.end()
            at = text.find("@", done)
        else:
            at = text.find("@", at + 1)
    return out


_DIGIT = re.compile("[0-9]")


def base_spans(text: str) -> list[tuple[int, int, str]]:
    """(start, end, kind), by start, then kind as listed in BASE."""
    found = [(s, 0, e) for s, e in emails(text)]
    if _DIGIT.search(text):
        for m in IP.finditer(text):
            if all(len(p.lstrip("0")) <= 3 and int(p.lstrip("0") or 0) <= 255 for p in m.group().split(".")):
                found.append((m.start(), 1, m.end()))
        for m in CARD.finditer(text):
            if m.end() - m.start() >= 12 and 12 <= len(d := _digits(m.group())) <= 19 and luhn(d):
                found.append((m.start(), 2, m.end()))
        if "+" in text:
            for m in PHONE.finditer(text):
                if 9 <= len(_digits(m.group())) <= 15:
                    found.append((m.start(), 3, m.end()))
    return [(s, e, BASE[k]) for s, k, e in sorted(found)]


def _entropy(s: str) -> float:
    return -sum(p * math.log2(p) for p in (s.count(c) / len(s) for c in set(s)))


def _iban_ok(s: str) -> bool:
    return int("".join(str(int(c, 36)) for c in s[4:] + s[:4])) % 97 == 1


def _wordy(span: str) -> bool:
    """Mostly words, as paths and names of files are."""
    return 2 * sum(len(w) for w in PIECES.findall(span) if len(w) > 3 and (w[1:].islower() or w.isupper())) > len(span)


def votes(kind: str, span: str, before: str) -> tuple[int, ...]:
    """1 for, -1 against, 0 none, of each labeler."""
    low = before.lower()
    if kind == "iban":
        known, check = (1 if span[:2] in IBAN_COUNTRIES else -1), (1 if _iban_ok(span) else -1)
    elif kind == "secret":
        known, check = (1 if span.startswith(SECRET_HEADS) else -1 if _wordy(span) else 0), (1 if _entropy(span) > 2.8 and _DIGIT.search(span) else -1)
    elif kind == "localphone":
        known, check = (1 if _digits(span)[:3] in AREA_WORDS else 0), (1 if len(set(_digits(span))) > 2 else -1)
    elif kind == "ssn":
        known, check = 0, (1 if len(set(_digits(span))) > 2 else -1)
    else:
        known, check = (1 if any(w.lower() in FIRST_NAMES for w in span.split()[1:]) else 0), (1 if len(span) > 7 else -1)
    return (
        1 if STRICT[kind].fullmatch(span) and not (kind == "secret" and known < 0) else -1,
        known,
        1 if any(w in low for w in CONTEXT_WORDS[kind]) else 0,
        -1 if any(w in low for w in AGAINST_WORDS) else 0,
        check,
        1 if BEFORE_VALUE.search(before) else 0,
    )


def features(kind: str, span: str, before: str) -> list[int]:
    """Hashed indicator features: shape, length, first letters, the last word before."""
    shape = re.sub(r"(.)\1+", r"\1", re.sub(r"[A-Z]", "A", re.sub(r"[a-z]", "a", re.sub(r"[0-9]", "0", span[:200]))))[:24]
    words = before.lower().split()[-2:]
    names = [kind, f"{kind}|s{shape}", f"{kind}|l{len(span) // 4}", f"{kind}|p{span[:4]}", f"{kind}|d{len(set(span)) // 3}", *(f"{kind}|w{w}" for w in words)]
    return sorted({zlib.crc32(x.encode()) % BUCKETS for x in names})


def secrets(text: str) -> list[tuple[int, int]]:
    """Long runs with both letters and digits, and values that something named like a secret is set to; in order, none within another."""
    found = []
    if _DIGIT.search(text):
        found = [m.span() for m in WIDE["secret"].finditer(text) if _DIGIT.search(m.group()) and PIECES.search(m.group())]
    for m in ASSIGNED.finditer(text) if "=" in text or ":" in text else ():
        if SETTING.search(text, max(0, m.start() - 16), m.start()) and not m[1].isdigit():
            found.append(m.span(1))
    out: list[tuple[int, int]] = []
    for s, e in sorted(found, key=lambda x: (x[0], -x[1])):
        if not out or s >= out[-1][1]:
            out.append((s, e))
    return out


def candidates(text: str, base: list[tuple[int, int, str]]) -> list[dict]:
    """Candidates of all added kinds; each kind's are swept once along the spans that are taken."""
    out, taken = [], sorted((s, e) for s, e, _ in base)
    for kind in ADDED:
        if kind in ("ssn", "localphone", "iban") and not _DIGIT.search(text):
            continue
        fresh, i, reach = [], 0, 0
        for s, e in secrets(text) if kind == "secret" else (m.span() for m in WIDE[kind].finditer(text)):
            while i < len(taken) and taken[i][0] < e:  # reach: how far the spans go that start before e
                reach = max(reach, taken[i][1])
                i += 1
            if reach > s:
                continue
            span, before = text[s:e], text[max(0, s - CONTEXT) : s]
            out.append({"kind": kind, "start": s, "end": e, "votes": list(votes(kind, span, before)), "hits": features(kind, span, before)})
            fresh.append((s, e))
        taken = sorted(taken + fresh)
    return out


CANDIDATE = pa.struct([("kind", pa.string()), ("start", pa.int64()), ("end", pa.int64()), ("votes", pa.list_(pa.int32())), ("hits", pa.list_(pa.int32()))])
FOUND = "doc_id long, base array<struct<start:long,end:long,kind:string>>, found array<struct<kind:string,start:long,end:long,votes:array<int>,hits:array<int>>>"


def extract(docs: DataFrame) -> DataFrame:
    """doc_id, base spans, judged candidates: one pass over all texts."""
    span = pa.struct([("start", pa.int64()), ("end", pa.int64()), ("kind", pa.string())])

    def kernel(batch: pa.RecordBatch) -> pa.RecordBatch:
        bases, found = [], []
        for x in batch.column("text"):
            text = x.as_py() or ""
            b = base_spans(text)
            bases.append([{"start": s, "end": e, "kind": k} for s, e, k in b])
            found.append(candidates(text, b))
        return pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(bases, pa.list_(span)), pa.array(found, pa.list_(CANDIDATE))], ["doc_id", "base", "found"])

    return map_arrow(docs.select("doc_id", "text"), kernel, FOUND)


def estimate(patterns: list[tuple[str, tuple[int, ...], float]], rounds: int = 60) -> dict[tuple[str, tuple[int, ...]], float]:
    """Posterior of each (kind, votes) from their counts, by expectation-maximisation with one table of vote rates for each labeler and class."""
    if not patterns:
        return {}
    kinds = sorted({k for k, _, _ in patterns})
    kind = np.array([kinds.index(k) for k, _, _ in patterns])
    v = np.array([p for _, p, _ in patterns]) + 1
    n = np.array([c for _, _, c in patterns], float)
    post = 1 / (1 + np.exp(-1.5 * (v - 1).sum(1)))  # start: the votes' balance
    for _ in range(rounds):
        prior = np.array([(n[kind == k] @ post[kind == k] + 1) / (n[kind == k].sum() + 2) for k in range(len(kinds))])
        log = np.log(prior[kind]) - np.log(1 - prior[kind])
        for j in range(v.shape[1]):
            for side, mass in ((1, n * post), (-1, n * (1 - post))):
                lean = np.array([1, 1, 2.0]) if side > 0 else np.array([2.0, 1, 1])  # votes lean to the truth
                rate = np.bincount(v[:, j], mass, 3) + lean
                log += side * np.log(rate / rate.sum())[v[:, j]]
        post = 1 / (1 + np.exp(-np.clip(log, -30, 30)))
    return {(k, tuple(p)): float(q) for (k, p, _), q in zip(patterns, post, strict=True)}


def train(examples: list[tuple[list[int], float, float]], steps: int = 300) -> np.ndarray:
    """Weights of a logistic classifier over hashed indicators (the last one is the bias), from soft labels with weights."""
    w = np.zeros(BUCKETS + 1)
    if not examples:
        w[-1] = -1
        return w
    x = np.zeros((len(examples), BUCKETS + 1))
    for i, (hits, _, _) in enumerate(examples):
        x[i, hits] = 1
    x[:, -1] = 1
    y, m = np.array([e[1] for e in examples]), np.array([e[2] for e in examples])
    m = m / m.mean()
    for _ in range(steps):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        w -= 0.5 * (x.T @ (m * (p - y)) / m.sum() + 1e-4 * w)
    return np.round(w, 9)


def fit(found: DataFrame) -> np.ndarray:
    """Count vote patterns over all documents, estimate reliabilities, train the span classifier."""
    c = found.select(F.explode("found").alias("c")).select("c.*")
    counted = c.groupBy("kind", "votes").agg(F.count("*").alias("n"))
    patterns = [(r["kind"], tuple(r["votes"]), float(r["n"])) for r in counted.collect()]  # at most kinds x 3^labelers rows
    post = estimate(sorted(patterns))
    shapes = c.groupBy("kind", "votes", "hits").agg(F.count("*").alias("n"))  # the same features count together
    order = Window.partitionBy("kind", "votes").orderBy(F.desc("n"), F.xxhash64("hits"), "hits")
    kept = shapes.withColumn("i", F.row_number().over(order)).where(F.col("i") <= EXAMPLES).collect()
    return train([(r["hits"], post[(r["kind"], tuple(r["votes"]))], float(r["n"])) for r in sorted(kept, key=lambda r: (r["kind"], r["votes"], r["i"]))])


def find(docs: DataFrame, name: str = "pii") -> DataFrame:
    """doc_id, base spans, all spans (base and added) of every whole text."""
    found = materialize(extract(docs), name)
    w = fit(found)
    span = pa.struct([("start", pa.int64()), ("end", pa.int64()), ("kind", pa.string())])

    def kernel(batch: pa.RecordBatch) -> pa.RecordBatch:
        spans = []
        for base, more in zip(batch.column("base").to_pylist(), batch.column("found").to_pylist(), strict=True):
            added = [{"start": c["start"], "end": c["end"], "kind": c["kind"]} for c in more if w[c["hits"]].sum() + w[-1] > 0]
            order = {k: i for i, k in enumerate((*BASE, *ADDED))}
            spans.append(sorted(base + added, key=lambda s: (s["start"], order[s["kind"]])))
        return pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("base"), pa.array(spans, pa.list_(span))], ["doc_id", "base", "spans"])

    return map_arrow(found, kernel, "doc_id long, base array<struct<start:long,end:long,kind:string>>, spans array<struct<start:long,end:long,kind:string>>")


def digest(found: DataFrame) -> DataFrame:
    """Counts by base kind, checksum of base spans, all spans as text."""
    line = lambda c: F.array_join(F.transform(c, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ",")
    count = lambda kind: F.size(F.filter("base", lambda s: s["kind"] == kind)).cast("long")
    return found.select("doc_id", *(count(k).alias(f"n_{k}") for k in BASE), F.sha2(line("base").cast("binary"), 256).alias("base_sha256"), line("spans").alias("spans"))


def mask(docs: DataFrame, name: str = "pii-mask") -> DataFrame:
    """The documents with each span replaced by [KIND]; other columns stay.

    One pass finds and replaces: the span classifier is fitted on the extracted candidates first, then applied where the text is.
    """
    w = fit(materialize(extract(docs), name))
    at = docs.columns.index("text")

    def kernel(batch: pa.RecordBatch) -> pa.RecordBatch:
        texts = []
        for x in batch.column(at):
            text = x.as_py()
            if text:
                base = base_spans(text)
                spans = base + [(c["start"], c["end"], c["kind"]) for c in candidates(text, base) if w[c["hits"]].sum() + w[-1] > 0]
                out, done = [], 0
                for s, e, k in sorted(spans, key=lambda s: (s[0], -s[1])):
                    if s >= done:
                        out += [text[done:s], f"[{k.upper()}]"]
                    done = max(done, e)
                text = "".join([*out, text[done:]])
            texts.append(text)
        return batch.set_column(at, "text", pa.array(texts, pa.string()))

    return map_arrow(docs, kernel, docs.schema)
