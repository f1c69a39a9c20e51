"""Personal data: exact patterns, and a linear-chain conditional random field over word shapes that adds spans.

The field is trained on the driver from a small labelled table (``seed_table``), travels with the tasks as two arrays,
and is decoded by a batched Viterbi over the stretches of text near a token that can carry personal data: one with a
digit, an at-sign or a spelled-out one, or a keyword of a secret. Elsewhere a token has no label other than "outside", so
those stretches are the only ones in which a label can differ.
"""

from __future__ import annotations

import hashlib
import random
import re
from bisect import bisect_right
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass
from functools import cache

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Kinds in the order that breaks ties of place; the first four are the base.
KINDS = ("email", "ip", "card", "phone", "secret")
LABELS = ("O", *(f"{p}-{k}" for k in KINDS for p in "BI"))
CONTEXT = 3

#: Fixed patterns of the base.
LOCAL = re.compile(r"[A-Za-z0-9._%+-]+\Z")
LOCAL_CHARS = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
DOMAIN = re.compile(r"[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
IP = re.compile(r"(?<![0-9])[0-9]+\.[0-9]+\.[0-9]+\.[0-9]+")
CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])+")
PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
TOKEN = re.compile(r"[^\x20\x09-\x0D]+")
#: What can carry personal data, and words that name a secret; long runs of capitals are keys even without a digit.
MARK = re.compile(r"[0-9@]|[\[(](?:at|dot)[\])]|[A-Z]{16}")
KEYWORDS = "password|passwd|pwd|secret|token|api_?key"
NAMED = re.compile(rf"\b(?:{KEYWORDS})\b", re.I)
STEMS = ("passw", "pwd", "secret", "token", "api")
#: What a finished span of a kind must hold.
HOLDS = {"email": re.compile(r"@|[\[(]at[\])]"), "ip": re.compile("[0-9]"), "phone": re.compile("[0-9]")}
#: Scores that one batch of the decoder holds (stretches times the longest of them), and words whose features are remembered.
CELLS, REMEMBERED = 1 << 16, 100_000
#: How often the training table must show a feature.
LEAST_SEEN = 4
OPENING, CLOSING = "\"'([{<", ".,;:!?\"')]}>"


def luhn(digits: str) -> bool:
    total = sum(int(d) if i % 2 == 0 else sum(divmod(2 * int(d), 10)) for i, d in enumerate(reversed(digits)))
    return total % 10 == 0


def only_digits(s: str) -> str:
    return "".join(c for c in s if "0" <= c <= "9")


def emails(text: str) -> list[tuple[int, int]]:
    """Leftmost non-overlapping addresses, walking from at-sign to at-sign, so that text without any costs one search."""
    found, done, at = [], 0, text.find("@")
    while at >= 0:
        start = at
        while start > done and text[start - 1] in LOCAL_CHARS:
            start -= 1
        if start < at and (m := DOMAIN.match(text, at + 1)):
            found.append((start, m.end()))
            done = m.end()
        else:
            done = max(done, at)  # no later address can begin before this sign
        at = text.find("@", at + 1)
    return found


def base_spans(text: str) -> list[tuple[int, int, str]]:
    """``(start, end, kind)`` of the four fixed kinds, by start and then kind."""
    spans = [(a, b, "email") for a, b in emails(text)]
    if re.search("[0-9]", text):
        spans += [(m.start(), m.end(), "ip") for m in IP.finditer(text) if all(len(p.lstrip("0")) <= 3 and int(p) <= 255 for p in m[0].split("."))]
        for m in CARD.finditer(text):
            if m.end() - m.start() >= 14 and 14 <= len(d := only_digits(m[0])) <= 19 and luhn(d):
                spans.append((m.start(), m.end(), "card"))
        if "+" in text:
            spans += [(m.start(), m.end(), "phone") for m in PHONE.finditer(text) if 10 <= len(only_digits(m[0])) <= 15]
    return sorted(spans, key=lambda s: (s[0], KINDS.index(s[2])))


def shape(word: str) -> str:
    """The word with digits as 9, lower case as a, upper case as A, and runs of one class cut to two."""
    out = []
    for c in word:
        k = "9" if c.isdigit() else "A" if c.isupper() else "a" if c.isalpha() else c
        if out[-2:] != [k, k]:
            out.append(k)
    return "".join(out)


def features(word: str) -> list[str]:
    """Features of one token by itself; words stand only by shape, length, class shares and a few markers."""
    core = word.lstrip(OPENING).rstrip(CLOSING)
    digits = only_digits(core)
    hexes = sum(c in "0123456789abcdefABCDEF" for c in core)
    out = [f"s:{shape(core)}", f"q:{re.sub(r'(.)\1+', r'\1', shape(core))}", f"n:{min(len(core), 24) // 4}", f"d:{min(len(digits), 20)}"]
    if core and len(digits) == len(core) and 14 <= len(digits) <= 19:
        out.append(f"luhn:{luhn(digits)}")
    if core and hexes == len(core) and len(core) >= 12 and digits and len(digits) < len(core):
        out.append("hex")
    if re.fullmatch(r"[A-Z0-9]{16,}", core) and len(digits) < len(core):
        out += ["key", f"key:{core[:4]}"]
    if DOMAIN.fullmatch(core) and "@" not in core and not digits:
        out.append("host")
    if (m := re.match(rf"(?i)({KEYWORDS})[=:]", core)) and len(core) >= m.end() + 6:
        out.append("assign")
    if re.fullmatch(rf"(?i)({KEYWORDS}|=|:)[=:]?", core):
        out.append("keyword")
    if m := re.fullmatch(r"[\[(](at|dot)[\])]", word):
        out += ["spelled", "spelled:" + m[1]]
    if "@" in core:
        out.append("at")
    if core in ("", "+"):
        out.append("bare")
    return out


def seed_table(rows: int = 540, seed: int = 7) -> list[list[tuple[str, str]]]:
    """Labelled token sequences for training: templates filled by a seeded generator, among invented plain words.

    Every kind has variants beyond the base patterns (spelled-out addresses, local telephone forms, assigned secrets),
    and a third of the rows hold look-alikes that are no personal data: versions, years, prices, sums and ranges.
    """
    r = random.Random(seed)
    pick = lambda chars, n: "".join(r.choice(chars) for _ in range(n))
    digits = lambda n: pick("0123456789", n)

    def plain() -> str:
        w = pick("abcdefghilmnorstuéèçñóäöüß", r.randint(2, 11))
        return (w.capitalize() if r.random() < 0.15 else w) + (r.choice([",", ".", ""]) if r.random() < 0.3 else "")

    def card() -> str:
        body = digits(15)
        return next(body + str(d) for d in range(10) if luhn(body + str(d)))

    makers = {
        "email": [lambda: [f"{pick('abcdefgh', 5)}.{digits(2)}@{pick('mnopq', 4)}.{pick('rst', 5)}.com"], lambda: [pick("abcdef", 6), "[at]", pick("ghijk", 5), "[dot]", "com"], lambda: [f"{pick('abcdef', 6)}(at){pick('ghi', 5)}.org"]],
        "ip": [lambda: [".".join(str(r.randint(1, 255)) for _ in range(4))]],
        "card": [lambda: [card()], lambda: (lambda c: [c[:4], c[4:8], c[8:12], c[12:]])(card())],
        "phone": [lambda: ["+1", f"({digits(3)})", f"{digits(3)}-{digits(4)}"], lambda: [f"({digits(3)})", f"{digits(3)}-{digits(4)}"], lambda: [f"{digits(3)}-{digits(3)}-{digits(4)}"], lambda: [f"+{digits(2)}", digits(3), digits(3), digits(4)]],
        "secret": [lambda: ["AKIA" + pick("ABCDEFGHIJKLMNOPQRSTUVWXYZ234567", 16)], lambda: ["AKIA" + pick("ABCDEFGHIJKLMNOPQRSTUVWXYZ", 16)], lambda: [f"password={pick('0123456789abcdef', 18)}"], lambda: [f"api_key={pick('abcdefghijklmnop0123456789', 24)}"], lambda: [f"password={pick('abcdefghijklmnopqrstuvwxyz', 12)}"], lambda: [f"api_key={pick('abcdefghijklmnopqrstuvwxyz', 20)}"]],
    }
    others = [lambda: [f"{r.randint(1, 9)}.{r.randint(0, 9)}"], lambda: [str(r.randint(1900, 2030))], lambda: [digits(r.randint(1, 9))], lambda: [f"{r.randint(1, 9)}.{r.randint(0, 9)}."], lambda: [f"${digits(3)}.{digits(2)}"], lambda: [f"{digits(2)}-{digits(2)}"], lambda: [f"{digits(4)}-{digits(2)}-{digits(2)}"], lambda: [f"{digits(2)}:{digits(2)}"], lambda: [f"{digits(1)},{digits(3)},{digits(3)}"], lambda: ["@" + pick("abcdef", 6)], lambda: ["CC", "BY-NC", "4.0."], lambda: [f"{digits(1)}.{digits(2)}.{digits(1)}"], lambda: ["/" + digits(3)], lambda: [digits(2) + "%"], lambda: ["the", "password", "is", plain()], lambda: ["a", "token", "of", plain()], lambda: ["secret", plain()], lambda: [pick("ABCDEFGHIJKLMNOPQRSTUVWXYZ", r.randint(16, 24))]]

    def not_card() -> str:
        while luhn(d := digits(16)):
            pass
        return d

    others.append(lambda: [not_card()])
    table = []
    for i in range(rows):
        row = [(plain(), "O") for _ in range(r.randint(1, 5))]
        if i % 3 == 2:
            row += [(w, "O") for w in r.choice(others)()]
        elif i % 9 == 4:
            row += [("token", "O"), ("=", "O"), (f'"{pick("0123456789abcdef", 40)}"', "B-secret")]
        else:
            kind = KINDS[(i // 3 + i) % len(KINDS)]
            row += [(w, ("B-" if j == 0 else "I-") + kind) for j, w in enumerate(r.choice(makers[kind])())]
        row += [(plain(), "O") for _ in range(r.randint(1, 5))]
        table.append(row)
    return table


@dataclass
class Field:
    """A trained field: a feature's row in ``emit`` has its weight for each label; ``step[a, b]`` follows a by b."""

    index: dict[str, int]
    emit: np.ndarray
    step: np.ndarray

    def rows(self, words: list[str], cache: dict[str, tuple[list[int], list[int], list[int]]]) -> np.ndarray:
        """Emission scores of the tokens of one stretch: own, previous and next features."""
        ids = []
        for w in words:
            if (known := cache.get(w)) is None:
                own = features(w)
                known = tuple([j for x in own if (j := self.index.get(p + x)) is not None] for p in ("", "<", ">"))
                if len(cache) < REMEMBERED and len(w) <= 64:
                    cache[w] = known
            ids.append(known)
        out = np.zeros((len(words), self.emit.shape[1]))
        for i, (own, _, _) in enumerate(ids):
            use = own + (ids[i - 1][1] if i else []) + (ids[i + 1][2] if i + 1 < len(ids) else [])
            out[i] = self.emit[use].sum(0)
        return out

    def decode(self, stretches: list[np.ndarray]) -> list[np.ndarray]:
        """Best label sequences of many stretches at once; work is by position over all that reach it, longest first.

        A batch holds stretches of like length, ``CELLS`` padded positions at most (or one longer stretch alone), so
        memory is linear in the longest stretch and does not grow with how many short ones stand beside it.
        """
        order = sorted((i for i in range(len(stretches)) if len(stretches[i])), key=lambda i: -len(stretches[i]))
        best: list[np.ndarray] = [np.zeros(0, int)] * len(stretches)
        k, lo = self.emit.shape[1], 0
        while lo < len(order):
            n = len(stretches[order[lo]])
            part = order[lo : lo + max(1, CELLS // n)]
            lo += len(part)
            size = np.array([len(stretches[i]) for i in part])
            score = np.zeros((n, len(part), k))
            for j, i in enumerate(part):
                score[: size[j], j] = stretches[i]
            back = np.zeros((n, len(part), k), np.int8)
            last = score[0]
            final = last.copy()
            for t in range(1, n):
                live = int((size > t).sum())
                paths = last[:live, :, None] + self.step
                back[t, :live] = paths.argmax(1)
                last = paths.max(1) + score[t, :live]
                final[:live] = last
            for j, i in enumerate(part):
                y = int(final[j].argmax())
                seq = np.zeros(size[j], int)
                for s in range(int(size[j]) - 1, -1, -1):
                    seq[s] = y
                    y = back[s, j, y]
                best[i] = seq
        return best


def train(table: list[list[tuple[str, str]]], rounds: int = 60, rate: float = 0.3, ridge: float = 1e-3) -> Field:
    """Maximum likelihood by full-batch adaptive gradient; forward and backward passes run over all rows at once.

    Features seen fewer than ``LEAST_SEEN`` times get no weight, so that shapes of single words leave the credit to what
    words have in common.
    """
    named, truth = [], []
    for seq in table:
        own = [features(w) for w, _ in seq]
        named.append([own[i] + (["<" + x for x in own[i - 1]] if i else []) + ([">" + x for x in own[i + 1]] if i + 1 < len(seq) else []) for i in range(len(seq))])
        truth.append([LABELS.index(y) for _, y in seq])
    often = Counter(x for seq in named for names in seq for x in names)
    index = {x: i for i, x in enumerate(x for x, n in often.items() if n >= LEAST_SEEN)}
    rows = [[[index[x] for x in names if x in index] for names in seq] for seq in named]
    k, n, longest = len(LABELS), len(rows), max(map(len, rows))
    at_row = np.array([i for i, r in enumerate(rows) for ids in r for _ in ids])
    at_pos = np.array([t for r in rows for t, ids in enumerate(r) for _ in ids])
    at_feature = np.array([f for r in rows for ids in r for f in ids])
    at_cell = at_row * longest + at_pos
    size = np.array([len(r) for r in rows])
    gold, gold_step = np.zeros((n, longest, k)), np.zeros((k, k))
    for i, ys in enumerate(truth):
        gold[i, np.arange(len(ys)), ys] = 1
        np.add.at(gold_step, (ys[:-1], ys[1:]), 1)
    emit, step = np.zeros((len(index), k)), np.zeros((k, k))
    for y, name in enumerate(LABELS):  # an inside label follows its own kind only
        if name[0] == "I":
            step[[j for j, x in enumerate(LABELS) if x[1:] != name[1:]], y] = -30
    fixed = step < 0
    seen_e, seen_s = np.full_like(emit, 1e-6), np.full_like(step, 1e-6)
    live = np.arange(longest)[None] < size[:, None]
    soft = lambda x, axis: (top := x.max(axis, keepdims=True)).squeeze(axis) + np.log(np.exp(x - top).sum(axis))
    for _ in range(rounds):
        score = np.stack([np.bincount(at_cell, emit[at_feature, y], n * longest) for y in range(k)], 1).reshape(n, longest, k)
        ahead = np.zeros_like(score)
        ahead[:, 0] = score[:, 0]
        for t in range(1, longest):
            ahead[:, t] = np.where(live[:, t, None], soft(ahead[:, t - 1, :, None] + step, 1) + score[:, t], ahead[:, t - 1])
        total = soft(ahead[:, -1], 1)
        behind = np.zeros_like(score)
        pairs = np.zeros((k, k))
        for t in range(longest - 1, 0, -1):
            inner = step[None] + (score[:, t] + behind[:, t])[:, None, :]
            p = np.exp(np.minimum(ahead[:, t - 1, :, None] + inner - total[:, None, None], 0)) * live[:, t, None, None]
            pairs += p.sum(0)
            behind[:, t - 1] = np.where(live[:, t, None], soft(inner, 2), behind[:, t - 1])
        marginal = np.exp(np.minimum(ahead + behind - total[:, None, None], 0)) * live[:, :, None]
        miss = (gold - marginal).reshape(-1, k)[at_cell]
        slope = np.stack([np.bincount(at_feature, miss[:, y], len(index)) for y in range(k)], 1) - ridge * emit
        slope_s = gold_step - pairs - ridge * step
        seen_e += slope**2
        seen_s += slope_s**2
        emit += rate * slope / np.sqrt(seen_e)
        step += np.where(fixed, 0, rate * slope_s / np.sqrt(seen_s))
    step[fixed] = -1e6
    return Field(index, emit, step)


@cache
def default_field() -> Field:
    """The field of the seed table, trained once in a process."""
    return train(seed_table())


def stretches(text: str) -> list[list[tuple[int, int]]]:
    """Runs of token places within ``CONTEXT`` tokens of one that can carry personal data or names a secret."""
    marks = [m.start() for m in MARK.finditer(text)]
    lower = text.lower()
    if any(stem in lower for stem in STEMS):
        marks = sorted(marks + [m.start() for m in NAMED.finditer(text)])
    if not marks:
        return []
    tokens = [m.span() for m in TOKEN.finditer(text)]
    starts = [a for a, _ in tokens]
    runs: list[list[int]] = []
    for i in dict.fromkeys(bisect_right(starts, at) - 1 for at in marks):
        lo, hi = max(0, i - CONTEXT), min(len(tokens), i + CONTEXT + 1)
        if runs and lo <= runs[-1][1]:
            runs[-1][1] = hi
        else:
            runs.append([lo, hi])
    return [tokens[lo:hi] for lo, hi in runs]


def _apart(extra: list[tuple[int, int, str]], base: list[tuple[int, int, str]]) -> list[tuple[int, int, str]]:
    """The spans of ``extra`` that overlap none of ``base``; both by start, walked together."""
    out, at, reach = [], 0, -1
    for a, b, kind in extra:
        while at < len(base) and base[at][0] <= a:
            reach = max(reach, base[at][1])
            at += 1
        if reach <= a and not (at < len(base) and base[at][0] < b):
            out.append((a, b, kind))
    return out


def _field_spans(text: str, run: list[tuple[int, int]], path: np.ndarray) -> Iterator[tuple[int, int, str]]:
    """Spans of one decoded stretch without outer punctuation.

    A card must pass its check digit, an address needs a digit or an at-sign; a secret may be letters only.
    """
    t = 0
    while t < len(run):
        name = LABELS[path[t]]
        end = t + 1
        if name != "O":
            while end < len(run) and LABELS[path[end]] == "I-" + name[2:]:
                end += 1
            a, b = run[t][0], run[end - 1][1]
            while a < b and text[a] in OPENING and not (name == "B-phone" and text[a] == "("):
                a += 1
            while b > a and text[b - 1] in CLOSING:
                b -= 1
            kind, found = name[2:], text[a:b]
            if found and (luhn(only_digits(found)) if kind == "card" else kind not in HOLDS or HOLDS[kind].search(found)):
                yield a, b, kind
        t = end


def find_spans(texts: list[str | None], field: Field, cache: dict | None = None) -> list[tuple[list, list]]:
    """For each text its base spans and all spans. Field spans are trimmed of outer punctuation and overlap no base span."""
    cache = {} if cache is None else cache
    base = [base_spans(t or "") for t in texts]
    runs = [(i, run) for i, t in enumerate(texts) for run in stretches(t or "")]
    paths = field.decode([field.rows([texts[i][a:b] for a, b in run], cache) for i, run in runs])
    more: list[list[tuple[int, int, str]]] = [[] for _ in texts]
    for (i, run), path in zip(runs, paths, strict=True):
        more[i] += _field_spans(texts[i], run, path)
    return [(own, sorted(own + _apart(extra, own), key=lambda s: (s[0], KINDS.index(s[2])))) for own, extra in zip(base, more, strict=True)]


def joined(spans: list[tuple[int, int, str]]) -> str:
    return ",".join(f"{k}:{a}:{b}" for a, b, k in spans)


def redact(text: str, spans: list[tuple[int, int, str]]) -> str:
    """The text with every span replaced by its kind in brackets; overlapping spans become the first's kind."""
    out, at = [], 0
    for a, b, kind in spans:
        if a >= at:
            out += [text[at:a], f"[{kind.upper()}]"]
        at = max(at, b)
    return "".join(out) + text[at:]


#: Texts (in characters) that are decoded together, at most, or one longer text.
BATCH_CHARS = 2_000_000


def _slices(texts: list[str | None]) -> Iterator[list[str | None]]:
    """Consecutive runs of texts of bounded total length."""
    lo = held = 0
    for i, t in enumerate(texts):
        if held and held + len(t or "") > BATCH_CHARS:
            yield texts[lo:i]
            lo, held = i, 0
        held += len(t or "")
    if lo < len(texts):
        yield texts[lo:]


def detect(docs: DataFrame, field: Field | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Counts of base spans and all spans of every document.

    ``(id, n_email, n_ip, n_card, n_phone, base_sha256, spans)``; ``spans`` is kind:start:end by start and kind, joined
    by commas, in code points with the end exclusive; ``base_sha256`` is the digest of the base spans in that form. Null
    and empty texts have none (the digest is that of an empty string). Ids of any type and size, null too, stay as they
    are, since only texts enter Python; repeated rows are treated one by one; further columns are not read. One pass, no
    shuffle; memory is linear in an Arrow batch and in the longest text.
    """
    field = field or default_field()
    names = [f"n_{kind}" for kind in KINDS[:4]]

    @F.pandas_udf(", ".join(f"{n} long" for n in names) + ", base_sha256 string, spans string")
    def find(batches: Iterator[pd.Series]) -> Iterator[pd.DataFrame]:
        cache: dict = {}
        for texts in batches:
            rows = []
            for part in _slices([t if isinstance(t, str) else None for t in texts]):
                for own, every in find_spans(part, field, cache):
                    rows.append((*(sum(s[2] == kind for s in own) for kind in KINDS[:4]), hashlib.sha256(joined(own).encode()).hexdigest(), joined(every)))
            yield pd.DataFrame(rows, columns=[*names, "base_sha256", "spans"])

    found = docs.select(F.col(id_col).alias(id_col), find(F.col(text_col)).alias("_found"))
    return found.select(id_col, *[F.col(f"_found.{c}").alias(c) for c in (*names, "base_sha256", "spans")])


def redact_texts(docs: DataFrame, field: Field | None = None, text_col: str = "text", length_col: str | None = "n_chars") -> DataFrame:
    """``docs`` with all spans replaced in ``text_col`` and, where present, ``length_col`` set to the new length.

    All columns and rows stay; null texts stay null.
    """
    field = field or default_field()

    @F.pandas_udf("string")
    def clean(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
        cache: dict = {}
        for texts in batches:
            out = []
            for part in _slices([t if isinstance(t, str) else None for t in texts]):
                out += [t if t is None else redact(t, every) for t, (_, every) in zip(part, find_spans(part, field, cache), strict=True)]
            yield pd.Series(out, dtype=object)

    out = docs.withColumn(text_col, clean(F.col(text_col)))
    if length_col and length_col in docs.columns:
        kind = dict(docs.dtypes)[length_col]
        out = out.withColumn(length_col, F.when(F.col(text_col).isNull(), F.col(length_col)).otherwise(F.length(text_col).cast(kind)))
    return out


def op7_pii(spark, sf_dir: str) -> DataFrame:
    return detect(spark.read.parquet(f"{sf_dir}/documents.parquet"))
