"""Operator 8, personal data: fixed patterns, and a linear-chain conditional random field beside them.

The field labels fine tokens (runs of letters, runs of digits, single other characters) with begin
and inside labels of four kinds.  Its features are word shapes, lengths, a few cue words and their
neighbours, hashed into a table.  It is trained on the driver from a small labelled table (given, or
`labelled_examples()`, which writes examples by rule), by full-batch gradients of the conditional
likelihood.  Texts are decoded by Viterbi in padded numpy batches of bounded size, long stretches by
themselves.  A span that passes the checks of its kind holds a digit, an @ or a written-out at, so only
words within `REACH` words of one of these are decoded; `reach=None` decodes all, with equal spans on
the test tables.

Spans of the patterns stay.  Spans of the field are added where they overlap no pattern's span and
pass the same checks of their kind (digits, checksum, octets).

Defined results: null and empty texts have no span; repeated rows get equal spans; an empty table
gives no row; other columns pass through, and added columns give way to theirs; patterns and field
take time and memory in proportion to a text's length.
"""

from __future__ import annotations

import hashlib
import random
import re
import string
import zlib
from collections import deque
from collections.abc import Callable, Iterator
from typing import NamedTuple

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from leakscope.llm.base import bounded_batches, free, sum_by_owner, table, text_parts

KINDS = ("email", "ip", "card", "phone")
#: The patterns of the contract.
PATTERNS = {
    "email": re.compile(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+"),
    "ip": re.compile(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)"),
    "card": re.compile(r"[0-9]([\x20-]?[0-9])+"),
    "phone": re.compile(r"\+[0-9][\x20().0-9-]+[0-9]"),
}
#: Parts of the same patterns that never start over in a run they have read, so long texts take linear time.
LOCAL = string.ascii_letters + string.digits + "._%+-"
DOMAIN = re.compile(r"@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++")
CHAIN = re.compile(r"[0-9]++(?:\.[0-9]++)*+")
GROUPS = re.compile(r"[0-9](?:[\x20-]?[0-9])++")
DIGITS = re.compile(r"[0-9]")
Span = tuple[int, int, str]


def luhn(digits: str) -> bool:
    total = 0
    for i, d in enumerate(reversed(digits)):
        n = ord(d) - 48
        if i % 2:
            n = n * 2 - 9 * (n > 4)
        total += n
    return total % 10 == 0


def valid(kind: str, found: str) -> bool:
    """The checks that a match of a kind must pass; a match that fails is dropped."""
    if kind == "email":
        return True
    if kind == "ip":
        parts = [p.lstrip("0") or "0" for p in re.findall("[0-9]+", found)]
        return len(parts) == 4 and all(len(p) <= 3 and int(p) <= 255 for p in parts)
    digits = re.sub("[^0-9]", "", found)
    if kind == "card":
        return 12 <= len(digits) <= 19 and luhn(digits)
    return 9 <= len(digits) <= 15


def email_matches(text: str) -> Iterator[tuple[int, int]]:
    """From each @ to the left as far as the local part reaches, and to the right."""
    end, at = 0, text.find("@")
    while at >= 0:
        head = text[end:at]
        size = len(head) - len(head.rstrip(LOCAL))
        m = DOMAIN.match(text, at) if size else None
        if m:
            yield at - size, m.end()
        end = m.end() if m else at + 1
        at = text.find("@", end)


def ip_matches(text: str) -> Iterator[tuple[int, int]]:
    """Chains of numbers between dots, four by four."""
    for m in CHAIN.finditer(text):
        if m.group().count(".") >= 3:
            parts = [(m.start() + x.start(), m.start() + x.end()) for x in re.finditer("[0-9]+", m.group())]
            for i in range(0, len(parts) - 3, 4):
                yield parts[i][0], parts[i + 3][1]


MATCHES: dict[str, Callable[[str], Iterator[tuple[int, int]]]] = {
    "email": email_matches,
    "ip": ip_matches,
    "card": lambda text: (m.span() for m in GROUPS.finditer(text)),
    "phone": lambda text: (m.span() for m in PATTERNS["phone"].finditer(text)),
}


def pattern_spans(text: str, kinds: tuple[str, ...] = KINDS) -> list[Span]:
    """Leftmost matches that do not overlap within a kind, by start and then kind: those of PATTERNS."""
    out = [(a, b, k) for k in kinds for a, b in MATCHES[k](text) if valid(k, text[a:b])]
    return sorted(out, key=lambda s: (s[0], KINDS.index(s[2])))


# --- the field -------------------------------------------------------------------------------

LABELS = ("O", *[f"{p}-{k}" for k in KINDS for p in "BI"])
TOKEN = re.compile(r"[^\W\d_]+|[0-9]+|\s+|[^\w\s]|\w")
TRIGGER = re.compile(r"[0-9]+|@+|[\[({]\s?(?:at|AT)\s?[\])}]")
WORD = re.compile(r"\S+")
REACH = 8
CUES = frozenset("at dot tel phone fon call mobile fax mail email e-mail card visa ip host server address addr ssn version license http https www".split())
TABLE = 1 << 12


class Field(NamedTuple):
    weights: np.ndarray  # TABLE x labels
    steps: np.ndarray  # from label x to label, impossible steps at -1e6
    first: np.ndarray


class Sequence(NamedTuple):
    tokens: list[str]
    starts: list[int]


def tokenise(text: str, start: int = 0, end: int | None = None) -> Sequence:
    """Tokens of a stretch without white space (which shows in the features of the token after it)."""
    toks, starts = [], []
    for m in TOKEN.finditer(text, start, len(text) if end is None else end):
        if not m.group().isspace():
            toks.append(m.group())
            starts.append(m.start())
    return Sequence(toks, starts)


def token_parts(text: str, start: int, end: int, most: int) -> Iterator[Sequence]:
    """The tokens of a stretch, at most `most` at a time."""
    toks, starts = [], []
    for m in TOKEN.finditer(text, start, end):
        if not m.group().isspace():
            toks.append(m.group())
            starts.append(m.start())
            if len(toks) == most:
                yield Sequence(toks, starts)
                toks, starts = [], []
    if toks:
        yield Sequence(toks, starts)


def _shape(tok: str) -> str:
    if tok.isascii() and tok.isdigit():
        n = len(tok)
        ok = "b" if n <= 3 and int(tok) <= 255 else ""
        return f"d{n if n <= 8 else '9-11' if n < 12 else '12-19' if n < 20 else '20+'}{ok}"
    if tok.isalpha():
        low = tok.lower()
        if low in CUES:
            return f"w:{low}"
        return ("A" if tok[0].isupper() else "a") + str(min(len(tok), 4))
    return f"p:{tok}"


_ids: dict[str, int] = {}


def _id(name: str) -> int:
    found = _ids.get(name)
    if found is None:
        if len(_ids) > 200_000:
            _ids.clear()
        found = _ids[name] = zlib.crc32(name.encode()) % TABLE
    return found


FEATURES = 12


def features(s: Sequence) -> np.ndarray:
    """Hashed features of each token: its shape, its neighbours' shapes, and whether space precedes."""
    shapes = ["<", "<", *map(_shape, s.tokens), ">", ">"]
    ends = [a + len(t) for a, t in zip(s.starts, s.tokens, strict=True)]
    glued = ["|", *["" if s.starts[i] == ends[i - 1] else "_" for i in range(1, len(ends))], "|", "|"]
    rows = []
    for i in range(len(s.tokens)):
        p2, p1, c, n1, n2 = shapes[i : i + 5]
        g, h = glued[i], glued[i + 1]
        rows.append([_id(x) for x in ("bias", f"c{c}", f"g{g}{c}", f"p{p1}{g}{c}", f"n{c}{h}{n1}", f"p1{p1}{g}", f"n1{n1}{h}", f"p2{p2}", f"n2{n2}", f"pp{p2}{p1}{g}{c}", f"nn{c}{h}{n1}{n2}", f"pn{p1}{c}{n1}")])
    return np.array(rows, np.int32).reshape(-1, FEATURES)


def _steps() -> tuple[np.ndarray, np.ndarray]:
    bad = np.zeros((len(LABELS), len(LABELS)), bool)
    for j, b in enumerate(LABELS):
        if b[0] == "I":
            bad[:, j] = [a[1:] != b[1:] or a == "O" for a in LABELS]
    return bad, np.array([x[0] == "I" for x in LABELS])


def _padded(seqs: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    n = max(len(s) for s in seqs)
    ids, on = np.zeros((len(seqs), n, FEATURES), np.int32), np.zeros((len(seqs), n), bool)
    for i, s in enumerate(seqs):
        ids[i, : len(s)], on[i, : len(s)] = s, True
    return ids, on


def _logsum(x: np.ndarray, axis: int) -> np.ndarray:
    top = x.max(axis=axis, keepdims=True)
    return (np.log(np.exp(x - top).sum(axis=axis, keepdims=True)) + top).squeeze(axis)


def train(examples: list[tuple[str, list[Span]]], rounds: int = 50, rate: float = 0.25, l2: float = 1e-4) -> Field:
    """Maximum conditional likelihood by AdaGrad steps on full-batch gradients (forward-backward)."""
    seqs = [tokenise(t) for t, _ in examples]
    gold = [labels_of(s, spans) for s, (_, spans) in zip(seqs, examples, strict=True)]
    ids, on = _padded([features(s) for s in seqs])
    n, length, size = *on.shape, len(LABELS)
    y = np.zeros((n, length), np.int64)
    for i, g in enumerate(gold):
        y[i, : len(g)] = g
    bad, bad_first = _steps()
    w, t = np.zeros((TABLE, size)), np.zeros((size, size))
    sw, st = np.full_like(w, 1e-6), np.full_like(t, 1e-6)
    first = np.where(bad_first, -1e6, 0.0)
    flat = ids[on]
    order = np.argsort(flat.ravel(), kind="stable")
    used, cuts = np.unique(flat.ravel()[order], return_index=True)
    one_hot = np.eye(size)[y] * on[..., None]
    moves = np.zeros_like(t)
    both = on[:, 1:] & on[:, :-1]
    np.add.at(moves, (y[:, :-1][both], y[:, 1:][both]), 1)
    for _ in range(rounds):
        steps = np.where(bad, -1e6, t)
        score = w[ids].sum(axis=2)
        fwd, back = np.zeros_like(score), np.zeros_like(score)
        fwd[:, 0] = score[:, 0] + first
        for k in range(1, length):
            nxt = _logsum(fwd[:, k - 1, :, None] + steps, 1) + score[:, k]
            fwd[:, k] = np.where(on[:, k, None], nxt, fwd[:, k - 1])
        for k in range(length - 2, -1, -1):
            prv = _logsum(steps[None] + (score[:, k + 1] + back[:, k + 1])[:, None, :], 2)
            back[:, k] = np.where(on[:, k + 1, None], prv, 0.0)
        z = _logsum(fwd[:, -1], 1)
        unary = np.exp(fwd + back - z[:, None, None]) * on[..., None]
        pair = np.zeros_like(t)
        for k in range(1, length):
            m = fwd[:, k - 1, :, None] + steps + (score[:, k] + back[:, k])[:, None, :] - z[:, None, None]
            pair += (np.exp(np.minimum(m, 0)) * on[:, k, None, None]).sum(axis=0)
        diff = (one_hot - unary)[on]
        per = np.repeat(diff, FEATURES, axis=0)[order]
        gw = np.zeros_like(w)
        gw[used] = np.add.reduceat(per, cuts, axis=0)
        gw, gt = gw / n - l2 * w, np.where(bad, 0.0, moves - pair) / n - l2 * t
        sw += gw**2
        st += gt**2
        w += rate * gw / np.sqrt(sw)
        t += rate * gt / np.sqrt(st)
    return Field(w.astype(np.float32), np.where(bad, -1e6, t).astype(np.float32), first.astype(np.float32))


def labels_of(s: Sequence, spans: list[Span]) -> list[int]:
    out = []
    for a in s.starts:
        hit = next((x for x in spans if x[0] <= a < x[1]), None)
        out.append(0 if hit is None else LABELS.index(("B-" if a == hit[0] else "I-") + hit[2]))
    return out


CELLS = 1 << 16  # tokens, with padding, that are decoded together


def viterbi(field: Field, seqs: list[np.ndarray]) -> list[np.ndarray]:
    """The best labels of each sequence, in padded batches of like lengths and at most CELLS tokens."""
    out: list[np.ndarray] = [np.zeros(0, np.int64)] * len(seqs)
    by_size = sorted((i for i in range(len(seqs)) if len(seqs[i])), key=lambda i: len(seqs[i]))
    a = 0
    while a < len(by_size):
        b = a + 1
        while b < len(by_size) and (b + 1 - a) * len(seqs[by_size[b]]) <= CELLS:
            b += 1
        part, a = by_size[a:b], b
        ids, on = _padded([seqs[i] for i in part])
        score = field.weights[ids].sum(axis=2)
        n, length = on.shape
        best, trace = score[:, 0] + field.first, np.zeros((n, length, len(LABELS)), np.int8)
        for k in range(1, length):
            m = best[:, :, None] + field.steps
            trace[:, k] = m.argmax(axis=1)
            best = np.where(on[:, k, None], m.max(axis=1) + score[:, k], best)
        at = best.argmax(axis=1)
        path = np.zeros((n, length), np.int64)
        for k in range(length - 1, -1, -1):
            path[:, k] = at
            if k:
                at = np.where(on[:, k], trace[np.arange(n), k, at], at)
        for i, row, o in zip(part, path, on, strict=True):
            out[i] = row[o]
    return out


def decode_long(field: Field, text: str, start: int, end: int, most: int = 4096) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(starts, ends, labels) of a long stretch's tokens: the same decoding, with the features of some
    thousand tokens at a time and nine bytes of trace for each."""
    starts, ends, traces = [], [], []
    best: np.ndarray | None = None
    context = Sequence([], [])
    waiting: Sequence | None = None

    def run(part: Sequence, after: Sequence) -> None:
        nonlocal best, context
        n, before = len(part.tokens), len(context.tokens)
        around = Sequence(context.tokens + part.tokens + after.tokens[:2], context.starts + part.starts + after.starts[:2])
        score = field.weights[features(around)[before : before + n]].sum(axis=1)
        trace = np.zeros((n, len(LABELS)), np.int8)
        for k in range(n):
            if best is None:
                best = score[k] + field.first
                continue
            m = best[:, None] + field.steps
            trace[k] = m.argmax(axis=0)
            best = m.max(axis=0) + score[k]
        starts.append(np.array(part.starts))
        ends.append(starts[-1] + [len(t) for t in part.tokens])
        traces.append(trace)
        context = Sequence((context.tokens + part.tokens)[-2:], (context.starts + part.starts)[-2:])

    for part in token_parts(text, start, end, most):
        if waiting:
            run(waiting, part)
        waiting = part
    if waiting is None:
        none = np.zeros(0, np.int64)
        return none, none, none
    run(waiting, Sequence([], []))
    trace = np.concatenate(traces)
    labels = np.empty(len(trace), np.int64)
    at = int(best.argmax())
    for k in range(len(trace) - 1, -1, -1):
        labels[k] = at
        at = trace[k, at]
    return np.concatenate(starts), np.concatenate(ends), labels


def stretches(text: str, reach: int | None = REACH) -> list[tuple[int, int]]:
    """Character ranges of all words (between white space) at most `reach` words from one with a
    trigger, merged; the whole text if `reach` is None."""
    if reach is None:
        return [(0, len(text))] if text else []
    out: list[list[int]] = []
    triggers = TRIGGER.finditer(text)
    hit = next(triggers, None)
    last: deque[int] = deque(maxlen=reach + 1)
    left = 0  # words still to be taken after the last trigger
    for m in WORD.finditer(text):
        if hit is None and not left:
            break
        start, end = m.span()
        last.append(start)
        hot = False
        while hit is not None and hit.start() < end:
            hot, hit = True, next(triggers, None)
        if hot:
            left = reach + 1
            if not out or out[-1][1] < last[0]:
                out.append([last[0], end])
        if left:
            out[-1][1] = end
            left -= 1
    return [(a, b) for a, b in out]


LONG = 20_000  # characters of a stretch that is decoded by itself


def field_spans(field: Field, texts: list[str], reach: int | None = REACH) -> list[list[Span]]:
    """Spans that the field finds in each text, checked by kind."""
    out: list[list[Span]] = [[] for _ in texts]
    short: list[tuple[int, Sequence]] = []
    for i, t in enumerate(texts):
        for a, b in stretches(t, reach):
            if b - a > LONG:
                starts, ends, labels = decode_long(field, t, a, b)
                out[i] += labelled_spans(t, starts, ends, labels)
            else:
                short.append((i, tokenise(t, a, b)))
    for first in range(0, len(short), 2048):
        part = short[first : first + 2048]
        for (i, s), labels in zip(part, viterbi(field, [features(s) for _, s in part]), strict=True):
            starts = np.array(s.starts, np.int64)
            out[i] += labelled_spans(texts[i], starts, starts + np.array([len(x) for x in s.tokens], np.int64), labels)
    return [sorted(x) for x in out]


def labelled_spans(text: str, starts: np.ndarray, ends: np.ndarray, labels: np.ndarray) -> list[Span]:
    """The spans that begin and inside labels make, those that pass the checks of their kind."""
    out = []
    for k in np.flatnonzero(labels % 2 == 1).tolist():  # odd labels begin a span
        j = k + 1
        while j < len(labels) and labels[j] == labels[k] + 1:
            j += 1
        a, b, kind = int(starts[k]), int(ends[j - 1]), LABELS[labels[k]][2:]
        if valid_added(kind, text[a:b]):
            out.append((a, b, kind))
    return out


def valid_added(kind: str, found: str) -> bool:
    """Checks on spans of the field: those of the patterns, and what makes a written-out address one."""
    if kind == "email":
        return bool(re.fullmatch(r"[\w.%+-]+\s*(?:@|[\[({]\s?at\s?[\])}])\s*[\w-]+(?:\s*(?:\.|[\[({]\s?dot\s?[\])}])\s*[\w-]+)+", found, re.I))
    if kind == "phone":
        return 10 <= len(DIGITS.findall(found)) <= 15 and not re.search(r"[A-Za-z]", found)
    return valid(kind, found)


def labelled_examples(n: int = 300, seed: int = 11) -> list[tuple[str, list[Span]]]:
    """A small labelled table written by rule: personal data in several forms among plain words, and what looks alike but is none."""
    r = random.Random(seed)
    bits = "th er on an re in ti es or ne la le de en que aux der ich ung ado os ar".split()
    word = lambda: "".join(r.choice(bits) for _ in range(r.randint(1, 4)))
    num = lambda k: "".join(r.choice("0123456789") for _ in range(k))

    def card() -> str:
        body = r.choice("3456") + num(r.choice((13, 14, 14, 14)))
        whole = next(body + c for c in "0123456789" if luhn(body + c))
        sep = r.choice(("", "", " ", "-", "."))
        return sep.join(whole[i : i + 4] for i in range(0, len(whole), 4))

    def phone() -> str:
        a, b, c = num(3), num(3), num(4)
        return r.choice((f"+{r.randint(1, 99)} ({a}) {b}-{c}", f"({a}) {b}-{c}", f"{a}-{b}-{c}", f"{a}.{b}.{c}", f"+{r.randint(1, 99)} {a} {b} {c}"))

    def email() -> str:
        user = word() + r.choice(("", ".", "_", ".")) + r.choice((word(), num(2)))
        return r.choice((f"{user}@{word()}{num(1)}.example.com", f"{user}@{word()}.org", f"{user} [at] {word()} [dot] com", f"{user}(at){word()}.net", f"{user} (at) {word()} (dot) org"))

    make = {"card": card, "phone": phone, "email": email, "ip": lambda: ".".join(str(r.randint(0, 255)) for _ in range(4))}
    plain = (
        lambda: f"Version {num(1)}.{num(1)}", lambda: f"{r.randint(1, 31)}.{r.randint(1, 12)}.{r.randint(1950, 2030)}", lambda: f"password={hashlib.md5(num(9).encode()).hexdigest()[:18]}",
        lambda: f'token = "{hashlib.md5(num(9).encode()).hexdigest()}"', lambda: f"{num(2)}.{num(2)} %", lambda: num(r.randint(1, 8)), lambda: f"{num(1)}.{num(1)}.{num(2)}",
        lambda: f"{num(4)}-{num(2)}-{num(2)}", lambda: f"{num(2)}:{num(2)}:{num(2)}", lambda: f"@{word()}", lambda: num(r.randint(20, 30)), lambda: f"AKIA{num(6)}{word().upper()}{num(4)}", lambda: f"({num(4)})", lambda: f"https://{word()}.org/{num(5)}?page={num(1)}",
    )
    out = []
    for _ in range(n):
        text, spans = "", []
        for _ in range(r.randint(1, 3)):
            text += " ".join(word() for _ in range(r.randint(1, 5))) + r.choice((" ", " ", ": ", "\n", ", "))
            if r.random() < 0.5:
                kind = r.choice(KINDS)
                item = make[kind]()
                spans.append((len(text), len(text) + len(item), kind))
            else:
                item = r.choice(plain)()
            text += item + r.choice((" ", ". ", ", ", "\n"))
        out.append((text + word(), spans))
    return out


def joined(spans: list[Span]) -> str:
    return ",".join(f"{k}:{a}:{b}" for a, b, k in spans)


def _byte_set(chars: bytes) -> np.ndarray:
    lut = np.zeros(256, np.int64)
    lut[list(chars)] = 1
    return lut


IS_DIGIT, IS_AT = _byte_set(b"0123456789"), _byte_set(b"@")
IS_CUE = _byte_set(b"@[({")


def find(df: DataFrame, text: str = "text", keep: list[str] | None = None, field: Field | None = None) -> DataFrame:
    """`keep` columns with n_<kind> of the patterns, base_sha256, spans and n_added (`_` goes before a name
    that is among `keep`)."""
    spark = df.sparkSession
    bounded_batches(spark)
    keep = [c for c in df.columns if c != text] if keep is None else keep
    held = spark.sparkContext.broadcast(train(labelled_examples()) if field is None else field)
    own = [f"_k{i}" for i in range(len(keep))]
    schema = ", ".join(f"{k} {df.schema[c].dataType.simpleString()}" for c, k in zip(keep, own, strict=True))
    names = [*[f"n_{k}" for k in KINDS], "base_sha256", "spans", "n_added"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        nothing = hashlib.sha256(b"").hexdigest()
        for batch in batches:
            n = batch.num_rows
            counts = np.zeros((len(KINDS), n), np.int64)
            sha, all_spans, added = [nothing] * n, [""] * n, np.zeros(n, np.int64)
            for part in text_parts(batch.column(len(keep))):
                digits, ats, cues = (sum_by_owner(lut[part.data], part.offsets) for lut in (IS_DIGIT, IS_AT, IS_CUE))
                rows = np.flatnonzero((digits >= 4) | (ats > 0) | (cues > 0))
                raw = part.data.tobytes()
                texts = [raw[part.offsets[i] : part.offsets[i + 1]].decode(errors="replace") for i in rows]
                for i, t, more in zip(rows, texts, field_spans(held.value, texts), strict=True):
                    kinds = tuple(k for k, on in zip(KINDS, (ats[i] > 0, digits[i] >= 4, digits[i] >= 12, digits[i] >= 9), strict=True) if on)
                    base = pattern_spans(t, kinds)
                    at = part.first + i
                    for _, _, k in base:
                        counts[KINDS.index(k), at] += 1
                    new = [s for s in more if all(s[1] <= b[0] or b[1] <= s[0] for b in base)]
                    added[at] = len(new)
                    if base:
                        sha[at] = hashlib.sha256(joined(base).encode()).hexdigest()
                    all_spans[at] = joined(sorted(base + new, key=lambda s: (s[0], KINDS.index(s[2]))))
            yield pa.RecordBatch.from_arrays([*batch.columns[: len(keep)], *map(pa.array, counts), pa.array(sha), pa.array(all_spans), pa.array(added)], names=[*own, *names])

    types = ", ".join([*[f"n_{k} long" for k in KINDS], "base_sha256 string", "spans string", "n_added long"])
    found = df.select(*[F.col(c).alias(k) for c, k in zip(keep, own, strict=True)], F.col(text).alias("_text")).mapInArrow(run, f"{schema}{', ' * bool(own)}{types}")
    return found.select(*[F.col(k).alias(c) for c, k in zip(keep, own, strict=True)], *[F.col(c).alias(free(c, keep)) for c in names])


def op8_crf_personal_data(spark: SparkSession, sf_dir: str) -> DataFrame:
    return find(table(spark, sf_dir, "documents").select("doc_id", "text"))
