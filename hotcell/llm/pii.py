"""Operator 6: personal data by fixed patterns and a linear-chain conditional random field over word-shape features.

The patterns give the base spans, leftmost and non-overlapping for each kind, and always stay. The random field reads the
lines that hold a digit, an at-sign or a spelt-out address (a span must hold one), word by word; its
features are the word's shape, its digits and signs, cue words and the shapes beside it; it is trained from a small
labelled table and decoded by Viterbi over batches of lines of like length. What it adds must pass the kind's own test
(digits, ranges, check sum) and touch no base span.

Null texts count as empty. Repeated rows and ids give a row each. Positions are code points, ends exclusive.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from .common import arrow_mapped, blocks, table

#: Fixed order of the kinds.
KINDS = ("email", "ip", "card", "phone")

Span = tuple[str, int, int]

# a run of digits can only begin where none precedes it, and gives none back: the same matches, in linear time
_LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
_DOMAIN = re.compile(r"[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)+")
_IP = re.compile(r"(?<![0-9])[0-9]++(?:\.[0-9]+)(?:\.[0-9]+)(?:\.[0-9]+)")
_CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])+")
_PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
_DIGIT = re.compile(r"[0-9]")


def luhn(digits: str) -> bool:
    total = 0
    for k, d in enumerate(reversed(digits)):
        n = int(d) * (1 + k % 2)
        total += n - 9 if n > 9 else n
    return total % 10 == 0


def valid(kind: str, found: str) -> bool:
    """The test that a match of a kind must pass."""
    digits = "".join(_DIGIT.findall(found))
    if kind == "ip":
        return all(len(p.lstrip("0")) <= 3 and int(p.lstrip("0") or 0) <= 255 for p in found.split("."))
    if kind == "card":
        return 12 <= len(digits) <= 19 and luhn(digits)
    if kind == "phone":
        return 9 <= len(digits) <= 15
    return True


def emails(text: str) -> Iterator[tuple[int, int]]:
    """Leftmost matches, found from their at-signs: the characters before it back to the last match, the domain after it."""
    end, at = 0, text.find("@")
    while at >= 0:
        start = at
        while start > end and text[start - 1] in _LOCAL:
            start -= 1
        m = _DOMAIN.match(text, at + 1) if start < at else None
        if m:
            yield start, m.end()
            end = m.end()
        at = text.find("@", max(at + 1, end))


def base_spans(text: str) -> list[Span]:
    out = [("email", a, b) for a, b in emails(text)]
    if _DIGIT.search(text):
        for kind, pattern in (("ip", _IP), ("card", _CARD), ("phone", _PHONE)):
            out += [(kind, *m.span()) for m in pattern.finditer(text) if valid(kind, m.group())]
    return in_order(out)


def in_order(spans: list[Span]) -> list[Span]:
    return sorted(spans, key=lambda s: (s[1], KINDS.index(s[0]), s[2]))


def listed(spans: list[Span]) -> str:
    return ",".join(f"{k}:{a}:{b}" for k, a, b in spans)


# --- the random field -------------------------------------------------------------------------------------------------

TAGS = ["O"] + [f"{p}-{k}" for k in KINDS for p in "BI"]
#: Hash buckets of the features.
WIDTH = 1 << 13
#: Words of a line that are decoded at once, and those that neighbouring pieces of a longer line share.
PIECE, EDGE = 4000, 40
_CUES = frozenset("at dot mail email e-mail phone tel call fax card visa ip host address contact number reach write".split())
_AT = re.compile(r"\bat\b\W{0,3}[\w-]{1,64}(?:\.[a-z0-9]|\W{1,3}dot\b)", re.I)
_TRIGGER = re.compile(rf"[0-9@]|{_AT.pattern}", re.I)
_WORD = re.compile(r"\S+")
_RUNS = ((re.compile(r"[0-9]+"), "9"), (re.compile(r"[A-Z]+"), "A"), (re.compile(r"[^\W\d_A-Z]+"), "a"))


def shape(word: str) -> str:
    s = word[:40]
    for pattern, sign in _RUNS:
        s = pattern.sub(sign, s)
    return s[:16]


def _names(words: list[str], shapes: list[str], k: int) -> Iterator[str]:
    w, low = words[k], words[k].lower().strip(".,:;()[]<>\"'")
    yield "bias"
    yield "s=" + shapes[k]
    yield f"digits={min(20, sum(map(str.isdigit, w)))}"
    yield f"signs={'@' in w}{w.count('.') if w.count('.') < 4 else 4}{'+' in w}{'(' in w}"
    yield "before=" + (shapes[k - 1] if k else "^")
    yield "after=" + (shapes[k + 1] if k + 1 < len(words) else "$")
    if low in _CUES:
        yield "cue=" + low
    if k and (p := words[k - 1].lower().strip(".,:;()[]")) in _CUES:
        yield "cue before=" + p
    if k + 1 < len(words) and (p := words[k + 1].lower().strip(".,:;()[]")) in _CUES:
        yield "cue after=" + p


def _bucket(name: str) -> int:
    return int.from_bytes(hashlib.blake2b(name.encode("utf-8", "surrogatepass"), digest_size=4).digest(), "little") % WIDTH


def feature_rows(words: list[str]) -> list[list[int]]:
    shapes = [shape(w) for w in words]
    return [[_bucket(n) for n in _names(words, shapes, k)] for k in range(len(words))]


class Field:
    """Weights of a linear chain: emission (feature, tag), transition (tag, tag), start (tag)."""

    def __init__(self, emission: np.ndarray, transition: np.ndarray, start: np.ndarray):
        self.emission, self.transition, self.start = emission, transition, start

    def scores(self, words: list[str]) -> np.ndarray:
        return np.stack([self.emission[f].sum(0) for f in feature_rows(words)])

    def decode(self, lines: list[list[str]]) -> list[list[int]]:
        """The best tags of each line of words; lines are padded to the longest of the batch."""
        n, t = np.array([len(x) for x in lines]), max(map(len, lines))
        e = np.zeros((len(lines), t, len(TAGS)))
        for k, words in enumerate(lines):
            e[k, : len(words)] = self.scores(words)
        best, back = self.start + e[:, 0], np.zeros((t, len(lines), len(TAGS)), np.int8)
        for k in range(1, t):
            step = best[:, :, None] + self.transition
            back[k] = step.argmax(1)
            after = step.max(1) + e[:, k]
            best = np.where((k < n)[:, None], after, best)
        out = []
        for i in range(len(lines)):
            tag = int(best[i].argmax())
            path = [tag]
            for k in range(n[i] - 1, 0, -1):
                tag = int(back[k, i, tag])
                path.append(tag)
            out.append(path[::-1])
        return out


def train(labelled: list[tuple[str, list[Span]]], rounds: int = 120, ridge: float = 0.02) -> Field:
    """Maximum likelihood by Adam steps over the whole table, forward-backward in one batch."""
    rows = []
    for text, spans in labelled:
        found = list(_WORD.finditer(text))
        tags = [0] * len(found)
        for kind, a, b in spans:
            inside = [k for k, m in enumerate(found) if m.start() < b and m.end() > a]
            for n, k in enumerate(inside):
                tags[k] = TAGS.index(("B-" if n == 0 else "I-") + kind)
        if found:
            rows.append((feature_rows([m.group() for m in found]), tags))
    count, t, wide, k = len(rows), max(len(r[1]) for r in rows), max(len(f) for r in rows for f in r[0]), len(TAGS)
    feats = np.full((count, t, wide), WIDTH)  # the last row of the weights stays zero
    gold, size = np.zeros((count, t), int), np.array([len(r[1]) for r in rows])
    for i, (f, y) in enumerate(rows):
        gold[i, : len(y)] = y
        for j, x in enumerate(f):
            feats[i, j, : len(x)] = x
    mask = np.arange(t) < size[:, None]
    onehot = np.eye(k)[gold] * mask[..., None]
    follow = mask[:, 1:]
    seen = np.einsum("itk,itl->kl", onehot[:, :-1] * follow[..., None], onehot[:, 1:])
    w = [np.zeros((WIDTH + 1, k)), np.zeros((k, k)), np.zeros(k)]
    first, second = [np.zeros_like(x) for x in w], [np.zeros_like(x) for x in w]
    total = lambda x, axis: (m := x.max(axis)) + np.log(np.exp(x - np.expand_dims(m, axis)).sum(axis))
    for step in range(1, rounds + 1):
        e = w[0][feats].sum(2)
        a, b = np.zeros((count, t, k)), np.zeros((count, t, k))
        a[:, 0] = w[2] + e[:, 0]
        for j in range(1, t):
            a[:, j] = np.where(mask[:, j, None], total(a[:, j - 1, :, None] + w[1], 1) + e[:, j], a[:, j - 1])
        z = total(a[:, -1], 1)
        for j in range(t - 2, -1, -1):
            b[:, j] = np.where(follow[:, j, None], total(w[1] + (e[:, j + 1] + b[:, j + 1])[:, None, :], 2), 0)
        node = np.exp(a + b - z[:, None, None]) * mask[..., None]
        edge = np.exp(a[:, :-1, :, None] + w[1] + (e[:, 1:] + b[:, 1:])[:, :, None, :] - z[:, None, None, None]) * follow[..., None, None]
        g = [np.zeros_like(w[0]), edge.sum((0, 1)) - seen, (node[:, 0] - onehot[:, 0]).sum(0)]
        np.add.at(g[0], feats.reshape(-1), np.repeat((node - onehot).reshape(-1, k), wide, axis=0))
        for n in range(3):
            g[n] += ridge * w[n]
            first[n] = 0.9 * first[n] + 0.1 * g[n]
            second[n] = 0.99 * second[n] + 0.01 * g[n] ** 2
            w[n] = w[n] - 0.1 * (first[n] / (1 - 0.9**step)) / (np.sqrt(second[n] / (1 - 0.99**step)) + 1e-8)
        w[0][WIDTH] = 0
    return Field(w[0][:WIDTH].copy(), w[1], w[2])


def small_table(seed: int = 7, size: int = 400) -> list[tuple[str, list[Span]]]:
    """A labelled table made by rule: invented prose with personal data in plain and in disguised forms, and look-alikes."""
    rng = np.random.default_rng(seed)
    pick = lambda xs: xs[int(rng.integers(len(xs)))]
    number = lambda n: "".join(str(d) for d in rng.integers(0, 10, n))
    letters = lambda n: "".join(chr(97 + c) for c in rng.integers(0, 26, n))
    name = lambda: letters(int(rng.integers(3, 9)))

    def card() -> str:
        head = number(15)
        body = next(head + str(d) for d in range(10) if luhn(head + str(d)))
        return pick([body, " ".join(body[i : i + 4] for i in range(0, 16, 4)), "-".join(body[i : i + 4] for i in range(0, 16, 4))])

    made = {
        "email": lambda: pick([f"{name()}.{number(2)}@{name()}.com", f"{name()}@{name()}.{name()}.org", f"{name()} (at) {name()} (dot) com", f"{name()} [at] {name()} [dot] org", f"{name()} at {name()} dot com", f"{name()}(at){name()}.net", f"{name()} at {name()}.com"]),
        "ip": lambda: ".".join(str(x) for x in rng.integers(0, 256, 4)),
        "card": card,
        "phone": lambda: pick([f"+1 ({number(3)}) 555-{number(4)}", f"({number(3)}) 555-{number(4)}", f"+{number(2)} {number(3)} {number(6)}", f"{number(3)}-{number(3)}-{number(4)}", f"{number(3)}.{number(3)}.{number(4)}", f"00{number(2)} {number(3)} {number(7)}"]),
    }
    like = [lambda: number(int(rng.integers(1, 7))), lambda: f"{number(1)}.", lambda: f"{number(1)}.{number(1)}.", lambda: f"v{number(1)}.{number(1)}.{number(1)}", lambda: f"19{number(2)}", lambda: f"AKIA{number(4)}{letters(6).upper()}", lambda: f"password={letters(3)}{number(4)}", lambda: f'"{number(3)}{letters(4)}{number(9)}"', lambda: number(9), lambda: f"20{number(2)}-0{number(1)}-1{number(1)}", lambda: f"{number(2)}:{number(2)}", lambda: f"{number(2)},{number(3)}", lambda: "at", lambda: f"@{name()}", lambda: f"{number(2)}%"]
    out = []
    for _ in range(size):
        text, spans = "", []
        for _ in range(int(rng.integers(4, 14))):
            kind = pick([None] * 9 + ["like", "like", *KINDS])
            word = (name().capitalize() if rng.random() < 0.2 else name()) if kind is None else pick(like)() if kind == "like" else made[kind]()
            text += " " * bool(text)
            if kind in made:
                spans.append((kind, len(text), len(text) + len(word)))
            text += word + pick(["", "", "", ".", ","])
        out.append((text, spans))
    return out


def added_spans(field: Field, texts: list[str], base: list[list[Span]]) -> list[list[Span]]:
    """What the random field finds beside the base spans of each text."""
    jobs: list[tuple[int, list[tuple[str, int]], bool, bool]] = []
    for n, text in enumerate(texts):
        if not _TRIGGER.search(text):
            continue
        at = 0
        for line in text.split("\n"):
            if _TRIGGER.search(line):
                words = [(m.group(), at + m.start()) for m in _WORD.finditer(line)]
                # a very long line is read in pieces that share EDGE words; of a piece's tags those off its edges count
                jobs += [(n, words[k : k + PIECE], k > 0, k + PIECE < len(words)) for k in range(0, max(1, len(words) - EDGE), PIECE - EDGE)]
            at += len(line) + 1
    out: list[list[Span]] = [[] for _ in texts]
    jobs.sort(key=lambda j: len(j[1]))
    at = 0
    while at < len(jobs):
        longest = len(jobs[min(len(jobs), at + 256) - 1][1])
        step = max(1, min(256, 60_000 // max(1, longest)))  # bounds the padded batch
        batch = jobs[at : at + step]
        at += step
        for (n, words, before, after), tags in zip(batch, field.decode([[w for w, _ in j[1]] for j in batch]), strict=True):
            low = words[EDGE // 2][1] if before else 0
            high = words[len(words) - EDGE // 2][1] if after else len(texts[n]) + 1
            out[n] += [s for s in _joined(texts[n], words, tags, base[n]) if low <= s[1] < high]
    return [sorted(set(x)) for x in out]


def _joined(text: str, words: list[tuple[str, int]], tags: list[int], base: list[Span]) -> list[Span]:
    out, k = [], 0
    while k < len(tags):
        if tags[k] == 0:
            k += 1
            continue
        kind, j = TAGS[tags[k]][2:], k + 1
        while j < len(tags) and TAGS[tags[j]] == f"I-{kind}":
            j += 1
        a, b = words[k][1], words[j - 1][1] + len(words[j - 1][0])
        while a < b and text[a] in "\"'<[,.;:":
            a += 1
        while b > a and text[b - 1] in "\"'>],.;:!?*#%&$":
            b -= 1
        if a < b and plausible(kind, text[a:b]) and all(b <= x or a >= y for _, x, y in base):
            out.append((kind, a, b))
        k = j
    return out


def plausible(kind: str, found: str) -> bool:
    """The test for what the field adds; stricter than a pattern's, since the words around it are free."""
    digits = _DIGIT.findall(found)
    if kind == "ip":
        return bool(_IP.fullmatch(found)) and valid(kind, found)
    if kind == "card":
        return bool(_CARD.fullmatch(found)) and valid(kind, found)
    if kind == "phone":
        return 9 <= len(digits) <= 15 and bool(re.fullmatch(r"\+?[0-9()][0-9().\x20-]+[0-9]", found)) and bool(re.search(r"[().\x20-]", found))
    return bool(_AT.search(found)) or "@" in found and bool(re.search(r"\.|\bdot\b", found, re.I))


def find(docs: DataFrame, labelled: list[tuple[str, list[Span]]] | None = None, keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """The kept columns, n_email, n_ip, n_card, n_phone and base_sha256 of the base spans, and spans, all of them."""
    spark = docs.sparkSession
    sent = spark.sparkContext.broadcast(train(labelled or small_table()))
    fields = ", ".join([*(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.select(*keep).schema), *(f"n_{k} long" for k in KINDS), "base_sha256 string, spans string"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in blocks(batches):
            texts = [t or "" for t in b.column("text").to_pylist()]
            base = [base_spans(t) for t in texts]
            more = added_spans(sent.value, texts, base)
            counts = [pa.array([sum(s[0] == k for s in x) for x in base], pa.int64()) for k in KINDS]
            digest = pa.array([hashlib.sha256(listed(x).encode()).hexdigest() for x in base], pa.string())
            both = pa.array([listed(in_order(x + y)) for x, y in zip(base, more, strict=True)], pa.string())
            yield pa.RecordBatch.from_arrays([*(b.column(i) for i in range(len(keep))), *counts, digest, both], [*keep, *(f"n_{k}" for k in KINDS), "base_sha256", "spans"])

    return arrow_mapped(docs.select(*keep, "text"), run, fields)


def op6_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    return find(table(spark, sf_dir, "documents"))
