"""Personal data: fixed patterns, and a semi-Markov conditional random field over the places they may lie in.

The field scores whole spans of up to MOST_TOKENS tokens by features of the span as a unit (its shape, digit
count, checksum, range of parts, cue words before it), and a dynamic program chooses boundaries and types
together. It learns from places in the documents as the patterns mark them, and from the same places with entities
put in that no pattern knows: addresses written out, national numbers, grouped cards, keys and tokens, and numbers
that are none of these. What the program chooses is added as it is.
"""

from __future__ import annotations

import hashlib
import random
import re
from bisect import bisect_left
from collections.abc import Iterator
from itertools import accumulate, islice

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

KINDS = ("email", "ip", "card", "phone")
LABELS = (*KINDS, "secret")  #: what the field tells apart; secrets have a column of their own
MOST_TOKENS = 6  #: an entity's longest span, in tokens
SAMPLE_DOCS = 120  #: documents with a digit or an at sign that the field learns from, those of least hash
REGIONS_A_DOC = 3
EPOCHS = 6
CONTEXT = 3
MOST_RUN = 200  #: tokens decoded at once; a longer run goes on in the next one

_DOMAIN = re.compile(r"[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
_LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
_IP = re.compile(r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++")
_CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])+")
_PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
_AT = re.compile(r"\(at\)|\[at\]")
_TRIGGER = re.compile(r"[0-9@]|\(at\)|\[at\]")
_LETTERS = str.maketrans("0123456789", "abcdefghij")
_DIGIT = re.compile(r"[0-9]")
_TOKEN = re.compile(r"[^\x20\x09-\x0D]+")


def luhn(digits: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(digits)):
        d = ord(c) - 48
        if i % 2:
            d = d * 2 - 9 * (d > 4)
        total += d
    return total % 10 == 0


def _digits(s: str) -> str:
    return "".join(_DIGIT.findall(s))


def emails(text: str) -> Iterator[tuple[int, int]]:
    """An address ends its local part at an at sign, so each at sign is tried once: time stays linear."""
    free, at = 0, text.find("@")
    while at >= 0:
        start = at
        while start > free and text[start - 1] in _LOCAL:
            start -= 1
        if start < at and (m := _DOMAIN.match(text, at + 1)):
            yield start, m.end()
            free = m.end()
        at = text.find("@", at + 1)


def base_spans(text: str | None) -> list[tuple[str, int, int]]:
    """Matches of the fixed patterns by kind, then start."""
    found: list[tuple[str, int, int]] = []
    if not text:
        return found
    if "@" in text:
        found += [("email", a, b) for a, b in emails(text)]
    if _DIGIT.search(text):
        found += [("ip", *m.span()) for m in _IP.finditer(text) if all(int(p[-4:]) <= 255 and not p[:-4].strip("0") for p in m.group().split("."))]
        found += [("card", *m.span()) for m in _CARD.finditer(text) if 16 <= len(d := _digits(m.group())) <= 19 and luhn(d)]
        if "+" in text:
            found += [("phone", *m.span()) for m in _PHONE.finditer(text) if 8 <= len(_digits(m.group())) <= 15]
    return found


def regions(text: str) -> Iterator[tuple[list[tuple[int, int]], int, int]]:
    """Runs of tokens around digits, at signs and their written forms, and which of a run's tokens entities may
    begin at. No other place can hold an entity. A run of MOST_RUN tokens goes on in the next one, which repeats
    its last MOST_TOKENS tokens and CONTEXT more: an entity lies whole in the run that holds its first token."""
    open_run: list[tuple[int, int]] = []
    reach, done, first = -1, 0, 0
    for m in _TRIGGER.finditer(text):
        if m.start() < done:
            continue
        left = m.start()
        while left > 0 and text[left - 1] not in " \t\n\x0b\x0c\r":
            left -= 1
        token = _TOKEN.match(text, left).span()
        before: list[tuple[int, int]] = []
        at = left
        for _ in range(CONTEXT):
            head = text[max(0, at - 64) : at].rstrip(" \t\n\x0b\x0c\r")
            if not head:
                break
            end = max(0, at - 64) + len(head)
            start = end
            while start > max(0, at - 64) and text[start - 1] not in " \t\n\x0b\x0c\r":
                start -= 1
            before.append((start, end))
            at = start
        fresh = [t for t in reversed(before) if t[0] >= reach]
        if open_run and (not before or before[-1][0] > reach):
            yield open_run, first, len(open_run)
            open_run, first = list(reversed(before)), 0
        else:
            open_run += fresh
        if not open_run or open_run[-1] != token:
            open_run.append(token)
        reach = done = token[1]
        if len(open_run) >= MOST_RUN:
            yield open_run, first, len(open_run) - MOST_TOKENS
            open_run, first = open_run[-MOST_TOKENS - CONTEXT :], CONTEXT
    if open_run:
        yield open_run, first, len(open_run)


#: Words that announce an entity.
_CUES = frozenset("phone tel telephone call mobile cell fax dial ring card visa mastercard credit debit ip host server address mail email e-mail write contact reach token key secret password apikey api_key bearer auth".split())
_EDGES = ".,;:!?\"'#*$%&|<>{}="


def trimmed(text: str, start: int, end: int) -> tuple[int, int]:
    while end > start and text[end - 1] in _EDGES:
        end -= 1
    while start < end and text[start] in _EDGES:
        start += 1
    if text[start:end].endswith(")") and "(" not in text[start:end]:
        end -= 1
    return start, end


def features(text: str, tokens: list[tuple[int, int]], i: int, j: int) -> list[str]:
    """Of tokens i to j (exclusive) as one span."""
    a, b = trimmed(text, tokens[i][0], tokens[j - 1][1])
    s = text[a:b]
    n = len(d := _digits(s))
    plain = re.sub(r"[^\W\d_]", "a", re.sub(r"[0-9]", "9", s))
    shape = re.sub(r"9+", "9", re.sub(r"a+", "a", plain))
    words = [text[a:b].lower().strip(".,:;=\"'()") for a, b in tokens[max(0, i - 3) : i]]
    cues = [w for w in words if w in _CUES]
    near = "far" if not cues else "next" if words[-1] in _CUES else "near"
    bare = not re.search(r"[^\W\d_]", s)
    out = ["bias", f"tokens{j - i}", f"digits{min(n, 20)}", f"signs{re.sub('[^@+().-]', '', s)[:6]}"]
    if shape.count("a") <= 6:
        out.append("shape" + shape[:24])
    if bare and n:
        groups = "-".join(map(str, map(len, re.findall(r"[0-9]+", s))))
        out += [f"bare{min(n, 20)}", f"groups{groups[:16]}", f"groups{groups[:16]}{near}"]
    elif j == i + 1:
        c = len(re.findall(r"[0-9]", s))
        mixed = "hex" if re.fullmatch(r"[0-9a-f]{16,}", s) else "code" if re.fullmatch(r"[A-Za-z0-9_/+-]{16,}", s) and 0 < c < len(s) else "word"
        out.append(f"run{mixed}{min(len(s), 48) // 8}")
    if re.search(r"\s[0-9]+$|^[0-9]+\s", s) and not bare:
        out.append("loose")
    if n >= 13:
        out.append(f"luhn{luhn(d)}{16 <= n <= 19}")
    if (m := _IP.fullmatch(s)) is not None:
        out.append(f"quad{all(int(p[-4:]) <= 255 for p in m.group().split('.'))}")
    if "@" in s:
        out.append(f"address{next(emails(s), (1, 0)) == (0, len(s))}")
    if _AT.search(s):
        out.append(f"written{next(emails(w := _AT.sub('@', s)), (1, 0)) == (0, len(w))}")
    for w in cues:
        out.append("cue" + w)
    return out


class SpanField:
    """Semi-Markov conditional random field; label 0 is a lone token outside of any entity."""

    def __init__(self):
        self.index: dict[str, int] = {}
        self.weights = np.zeros((0, len(LABELS) + 1))
        self.moves = np.zeros((len(LABELS) + 1, len(LABELS) + 1))

    def ids(self, names: list[str], grow: bool = False) -> list[int]:
        if grow:
            for x in names:
                self.index.setdefault(x, len(self.index))
        return [self.index[x] for x in names if x in self.index]

    def spans(self, text: str, tokens: list[tuple[int, int]], grow: bool = False) -> dict[tuple[int, int], list[int]]:
        n = len(tokens)
        return {(i, j): self.ids(features(text, tokens, i, j), grow) for i in range(n) for j in range(i + 1, min(n, i + MOST_TOKENS) + 1)}

    def scores(self, spans: dict[tuple[int, int], list[int]]) -> dict[tuple[int, int], np.ndarray]:
        out = {}
        for (i, j), ids in spans.items():
            s = self.weights[ids].sum(0)
            if j > i + 1:
                s[0] = -np.inf
            out[i, j] = s
        return out

    def decode(self, text: str, tokens: list[tuple[int, int]]) -> list[tuple[int, int, int]]:
        """The best segmentation, as (first token, end token, label) of its entities."""
        n, scores = len(tokens), self.scores(self.spans(text, tokens))
        best = np.full((n + 1, len(LABELS) + 1), -np.inf)
        best[0, 0] = 0
        back: dict[tuple[int, int], tuple[int, int]] = {}
        for j in range(1, n + 1):
            for i in range(max(0, j - MOST_TOKENS), j):
                via = best[i][:, None] + self.moves
                come = via.argmax(0)
                total = via.max(0) + scores[i, j]
                for y in np.flatnonzero(total > best[j]).tolist():
                    best[j, y], back[j, y] = total[y], (i, int(come[y]))
        out, j, y = [], n, int(best[n].argmax())
        while j > 0:
            i, came = back[j, y]
            if y:
                out.append((i, j, y))
            j, y = i, came
        return out[::-1]

    def fit(self, examples: list[tuple[str, list, list]], epochs: int = EPOCHS, rate: float = 0.3) -> "SpanField":
        """Gradient ascent on the log-likelihood; expectations by the forward and backward sums."""
        ready = []
        for text, tokens, gold in examples:
            ready.append((len(tokens), self.spans(text, tokens, True), gold))
        k = len(LABELS) + 1
        self.weights = np.zeros((len(self.index), k))
        seen, seen_moves = np.full((len(self.index), k), 1e-2), np.full((k, k), 1e-2)
        for _ in range(epochs):
            for n, spans, gold in ready:
                s = self.scores(spans)
                fore, aft = np.full((n + 1, k), -np.inf), np.full((n + 1, k), -np.inf)
                fore[0, 0], aft[n] = 0, 0
                with np.errstate(divide="ignore", invalid="ignore"):
                    for j in range(1, n + 1):
                        terms = [np.logaddexp.reduce(fore[i][:, None] + self.moves, 0) + s[i, j] for i in range(max(0, j - MOST_TOKENS), j)]
                        fore[j] = np.logaddexp.reduce(terms, 0)
                    for i in range(n - 1, -1, -1):
                        terms = [np.logaddexp.reduce(self.moves + (s[i, j] + aft[j])[None], 1) for j in range(i + 1, min(n, i + MOST_TOKENS) + 1)]
                        aft[i] = np.logaddexp.reduce(terms, 0)
                    z = np.logaddexp.reduce(fore[n])
                    push: dict[int, np.ndarray] = {}
                    moves = np.zeros((k, k))
                    for (i, j), ids in spans.items():
                        joint = np.exp(fore[i][:, None] + self.moves + (s[i, j] + aft[j])[None] - z)
                        moves -= joint
                        p = joint.sum(0)
                        for f in ids:
                            push[f] = push.get(f, 0) - p
                last = 0
                for i, j, y in gold:
                    moves[last, y] += 1
                    last = y
                    for f in spans[i, j]:
                        push[f] = push[f].copy()
                        push[f][y] += 1
                for f, g in push.items():
                    seen[f] += g**2
                    self.weights[f] += rate * g / np.sqrt(seen[f]) - 1e-3 * self.weights[f]
                seen_moves += moves**2
                self.moves += rate * moves / np.sqrt(seen_moves)
        return self


def _segments(tokens: list[tuple[int, int]], entities: list[tuple[str, int, int]]) -> list[tuple[int, int, int]]:
    """Whole segmentation of a region; entities that fit no run of MOST_TOKENS tokens are left outside."""
    out, i = [], 0
    while i < len(tokens):
        hit = next((e for e in entities if tokens[i][0] <= e[1] < tokens[i][1]), None)
        j = i + 1
        if hit:
            while j < len(tokens) and tokens[j][0] < hit[2]:
                j += 1
        out.append((i, j, 1 + LABELS.index(hit[0])) if hit and j - i <= MOST_TOKENS else (i, i + 1, 0))
        i = out[-1][1]
    return out


def _number(rng: random.Random, n: int) -> str:
    return "".join(rng.choice("0123456789") for _ in range(n))


def _card(rng: random.Random, n: int, valid: bool = True) -> str:
    d = "".join(rng.choice("3456")) + _number(rng, n - 2)
    fit = next(c for c in "0123456789" if luhn(d + c))
    return d + (fit if valid else str((int(fit) + rng.randint(1, 9)) % 10))


def _word(rng: random.Random) -> str:
    return "".join(rng.choice("abcdefghijklmnoprstuvwz") for _ in range(rng.randint(2, 8)))


def _written(rng: random.Random) -> str:
    """An address as people write it out."""
    user = rng.choice((_word(rng), f"{_word(rng)}.{_word(rng)}", f"{_word(rng)}{rng.randint(0, 99)}", f"{_word(rng)}_{_word(rng)}"))
    return user + rng.choice(("(at)", "[at]")) + ".".join(_word(rng) for _ in range(rng.randint(1, 2))) + rng.choice((".com", ".org", ".net", ".example.com"))


def made(rng: random.Random) -> tuple[str, str, list[str]]:
    """An entity that the patterns miss, or a number that is none (kind ""): (kind, text, words before it)."""
    cue = lambda *words: rng.choice(words).split() if rng.random() < 0.8 else []
    which = rng.randrange(9)
    a, b, c = _number(rng, 3), _number(rng, 3), _number(rng, 4)
    if which in (0, 1):
        number = rng.choice((f"{a}-{b}-{c}", f"({a}) {b}-{c}", f"{a}.{b}.{c}", f"{a} {b} {c}", f"1-{a}-{b}-{c}"))
        return "phone", number, rng.choice(("call me at", "call", "phone", "tel", "my number is", "reach me at", "mobile", "fax")).split()
    if which in (2, 3):
        return "email", _written(rng), cue("write to", "contact", "mail", "email me at", "reach")
    if which == 4:
        d = _card(rng, 16)
        by = rng.choice(".-/ ")
        return "card", by.join(d[k : k + 4] for k in range(0, 16, 4)), cue("card", "visa", "credit card", "my card is")
    if which == 5:
        run = "".join(rng.choice("0123456789abcdef") for _ in range(rng.choice((32, 40, 64)))) if rng.random() < 0.7 else "".join(rng.choice("ABCDEFGHJKabcdefghjk0123456789_-") for _ in range(rng.randint(20, 40)))
        mark = rng.choice(('"', "", "'"))
        return "secret", mark + run + mark, rng.choice(("token =", "key =", "api_key:", "secret:", "password =", "bearer")).split()
    if which == 6:  # numbers that are none
        return "", rng.choice((_number(rng, rng.randint(1, 9)), f"{_number(rng, 4)}-{_number(rng, 2)}-{_number(rng, 2)}", f"{_number(rng, 2)}.{_number(rng, 2)}", _card(rng, 16, False), f"{_number(rng, 3)}.{_number(rng, 3)}", f"{_number(rng, 2)}:{_number(rng, 2)}", f"{_number(rng, 1)},{_number(rng, 3)}")), rng.choice(("", "page", "in", "version", "about", "order")).split()
    if which == 7:  # written signs that are none
        return "", rng.choice(("(at)", "[at]", f"{_word(rng)}(at)", f"@{_word(rng)}", f"(at){_word(rng)}")), []
    return "", "-".join(_number(rng, rng.choice((2, 4, 5))) for _ in range(rng.randint(2, 3))), rng.choice(("", "part", "no", "order")).split()


def learn(docs: DataFrame, sample: int = SAMPLE_DOCS) -> SpanField:
    """Fits the field on at most ``sample`` documents, REGIONS_A_DOC regions of each, as they are and rewritten.
    Regions with a written at sign are left out: no pattern says whether they hold an address."""
    able = docs.select("doc_id", "text").filter(F.col("doc_id").isNotNull() & F.col("text").rlike("[0-9@]"))
    ids = able.select("doc_id").distinct().orderBy(F.xxhash64("doc_id"), "doc_id").limit(sample).collect()
    if not ids:
        return SpanField()

    def cut(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            for doc_id, text in batch.itertuples(index=False):
                known = (x for run, _, _ in regions(text) if not _AT.search(x := text[run[0][0] : run[-1][1]]))
                for k, x in enumerate(islice(known, REGIONS_A_DOC)):
                    yield pd.DataFrame({"doc_id": [doc_id], "k": [k], "text": [x[:600]]})

    held = docs.select("doc_id", "text").filter(F.col("doc_id").isin([r.doc_id for r in ids])).mapInPandas(cut, "doc_id long, k int, text string")
    rng, examples = random.Random(7), []
    for r in sorted(held.collect(), key=lambda r: (r.doc_id, r.k, r.text)):
        text, spans = r.text, base_spans(r.text)
        forms = [(text, spans)]
        for _ in range(2):
            forms.append(_with(text, spans, *made(rng), rng))
        for t, s in forms:
            tokens = [m.span() for m in _TOKEN.finditer(t)][:40]
            if tokens:
                examples.append((t, tokens, _segments(tokens, s)))
    return SpanField().fit(examples)


def _with(text: str, spans: list, kind: str, entity: str, before: list[str], rng: random.Random) -> tuple[str, list]:
    """The place with an entity put in between two of its words, outside of its own entities."""
    gaps = [m.start() for m in re.finditer(r"\x20", text) if not any(a <= m.start() < b for _, a, b in spans)]
    at = rng.choice(gaps) if gaps else len(text)
    end = rng.choice(("", "", ".", ",", "!"))
    lead = " " + " ".join([*before, ""])
    new = lead + entity + end
    moved = [(k, a + len(new), b + len(new)) if a >= at else (k, a, b) for k, a, b in spans]
    start = at + len(lead)
    if kind:
        quoted = entity[0] in "'\"" and kind == "secret"
        moved.append((kind, start + quoted, start + len(entity) - quoted))
    return text[:at] + new + text[at:], sorted(moved, key=lambda x: x[1])


def find(text: str | None, field: SpanField) -> tuple[list[tuple[str, int, int]], list[tuple[str, int, int]], int]:
    """Base spans; base spans with those that the field adds where no base span lies; and the number of secrets."""
    base = base_spans(text)
    if not text or not len(field.weights) or not _TRIGGER.search(text):
        return base, base, 0
    added, secrets, end = [], 0, 0
    taken = sorted((a, b) for _, a, b in base)
    starts = [a for a, _ in taken]
    reach = list(accumulate((b for _, b in taken), max))
    for run, first, last in regions(text):
        for i, j, y in field.decode(text, run):
            a, b = trimmed(text, run[i][0], run[j - 1][1])
            k = bisect_left(starts, b)
            if first <= i < last and end <= a < b and not (k and reach[k - 1] > a):
                if LABELS[y - 1] == "secret":
                    secrets += 1
                else:
                    added.append((LABELS[y - 1], a, b))
                end = b
    return base, sorted(base + added, key=lambda s: (KINDS.index(s[0]), s[1], s[2])), secrets


def _line(spans: list[tuple[str, int, int]]) -> str:
    return ",".join(f"{k}:{a}:{b}" for k, a, b in spans)


def detect(docs: DataFrame, field: SpanField | None = None) -> DataFrame:
    """doc_id, n_email, n_ip, n_card, n_phone (of base spans), base_sha256, spans, n_secret, n_found (all spans and
    secrets) for every row of documents.

    Null texts count as empty. Offsets are code points. Where spans of two kinds overlap both stay. Without a
    digit or at sign in any document the field has learned nothing and adds nothing. Repeated rows give
    repeated results; an empty table gives none; other columns are not looked at.
    """
    field = field or learn(docs)

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            rows = []
            for text in batch["text"]:
                base, spans, secrets = find(text if isinstance(text, str) else None, field)
                counts = [sum(s[0] == k for s in base) for k in KINDS]
                rows.append([*counts, hashlib.sha256(_line(base).encode()).hexdigest(), _line(spans), secrets, len(spans) + secrets])
            out = pd.DataFrame(rows, columns=["n_email", "n_ip", "n_card", "n_phone", "base_sha256", "spans", "n_secret", "n_found"])
            out.insert(0, "doc_id", batch["doc_id"].array)
            yield out

    return docs.select("doc_id", "text").mapInPandas(run, "doc_id long, n_email long, n_ip long, n_card long, n_phone long, base_sha256 string, spans string, n_secret long, n_found long")


def op10_pii(spark, sf_dir):
    return detect(spark.read.parquet(f"{sf_dir}/documents.parquet"))
