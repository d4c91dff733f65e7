"""Personal data: exact base patterns, and a linear-chain conditional random field that adds spans.

Base patterns decide by rule.  The field labels words by their shape and their neighbours' shapes, is trained
here from a small labelled table (``training_table``, or the caller's), and is decoded by Viterbi over padded numpy
batches.  It adds spans of the base kinds that the patterns leave out (local phone numbers, card numbers with a wrong
check digit, ...) and a kind of its own, ``secret`` (keys, tokens, passwords).  Only stretches near a word with a
digit or an ``@`` are decoded: everywhere else each word's only admissible label is O, by construction of the label
set (all kinds hold a digit or an @).
"""

from __future__ import annotations

import functools
import hashlib
import re

import numpy as np
import pyarrow as pa
import pyarrow.compute
from pyspark.sql import DataFrame

from evoshape.llm.textops import blocks, released, utf8

KINDS = ("email", "ip", "card", "phone")

# The base patterns of the contract.
_DOMAIN = re.compile(r"[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+")
_IP = re.compile(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)")
_CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])+")
_PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
_LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")


def luhn(digits: str) -> bool:
    total = 0
    for k, ch in enumerate(reversed(digits)):
        d = ord(ch) - 48
        if k % 2:
            d = d * 2 - 9 * (d > 4)
        total += d
    return total % 10 == 0


def _digits(s: str) -> str:
    return "".join([c for c in s if "0" <= c <= "9"])


def _emails(text: str) -> list[tuple[int, int]]:
    """Leftmost non-overlapping matches, found from each @ outwards: linear in the text."""
    out, free, at = [], 0, text.find("@")
    while at >= 0:
        start = at
        while start > free and text[start - 1] in _LOCAL:
            start -= 1
        m = _DOMAIN.match(text, at + 1) if start < at else None
        if m:
            out.append((start, m.end()))
            free = m.end()
        at = text.find("@", max(at + 1, free))
    return out


def base_spans(text: str) -> list[tuple[str, int, int]]:
    """Base matches as (kind, start, end), by kind as in KINDS, then by start."""
    out = [("email", s, e) for s, e in _emails(text)] if "@" in text else []
    out += [("ip", m.start(), m.end()) for m in _IP.finditer(text) if all(len(p.lstrip("0")) < 4 and int(p) <= 255 for p in m[0].split("."))]
    out += [("card", m.start(), m.end()) for m in _CARD.finditer(text) if 16 <= len(d := _digits(m[0])) <= 19 and luhn(d)]
    if "+" in text:
        out += [("phone", m.start(), m.end()) for m in _PHONE.finditer(text) if 8 <= len(_digits(m[0])) <= 15]
    return out


# -- the field -------------------------------------------------------------------------------------

#: What the field may find: the base kinds and secrets.
FOUND = (*KINDS, "secret")
LABELS = ("O", *FOUND)
#: Words decoded on each side of a word with a digit or an @.
REACH = 3
_WORD = re.compile(r"[^\x20\x09-\x0D]+")
_HAS = re.compile("[0-9@]")
BUCKETS = 1 << 14


def shape(word: str) -> str:
    """Classes of characters of the whole word, runs shortened to two: ``(555) -> (dd)``."""
    out = []
    for c in word:
        k = "d" if "0" <= c <= "9" else "x" if c.islower() else "X" if c.isupper() else "x" if c.isalpha() else c
        if len(out) < 2 or out[-1] != k or out[-2] != k:
            out.append(k)
    return "".join(out)


@functools.lru_cache(maxsize=50_000)
def _features(word: str) -> tuple[int, ...]:
    s = shape(word)
    n = sum("0" <= c <= "9" for c in word)
    parts = (f"s={s}", f"n={min(n, 20)}", f"dots={min(word.count('.'), 4)}", f"p={s[:2]}", f"e={s[-2:]}", f"w={word.lower()}" if n == 0 and len(word) < 12 else "w")
    return tuple(int.from_bytes(hashlib.blake2b(p.encode(), digest_size=4).digest(), "little") % BUCKETS for p in parts)


def _position_features(words: list[str]) -> np.ndarray:
    """Feature buckets of each word: its own, and the shape and size of both neighbours."""
    own = [_features(w) for w in words]
    none = (7, 7, 7, 7, 7, 7)
    rows = []
    for k, f in enumerate(own):
        left = own[k - 1] if k else none
        right = own[k + 1] if k + 1 < len(own) else none
        rows.append(f + ((left[0] * 31 + 1) % BUCKETS, (left[1] * 37 + 2) % BUCKETS, (left[5] * 53 + 5) % BUCKETS, (right[0] * 41 + 3) % BUCKETS, (right[1] * 43 + 4) % BUCKETS))
    return np.array(rows, np.int64).reshape(len(words), 11)


def training_table(n: int = 1200, seed: int = 7) -> list[tuple[list[str], list[str]]]:
    """The small labelled table: words and labels, drawn from templates by a fixed seed."""
    r = np.random.default_rng(seed)
    digits = lambda k: "".join(map(str, r.integers(0, 10, k)))
    letters = lambda k: "".join(r.choice(list("abcdefghiklmnoprstuvw"), k))
    hexes = lambda k: "".join(r.choice(list("0123456789abcdef"), k))
    plain = lambda: letters(int(r.integers(2, 11)))

    def card() -> str:
        body = digits(15)
        return body + digits(1) if r.random() < 0.5 else next(body + str(c) for c in range(10) if luhn(body + str(c)))  # mistyped ones count too

    def secret() -> str:
        value = hexes(int(r.choice([32, 40, 64]))) if r.random() < 0.5 else letters(4) + digits(4) + letters(6).upper() + digits(2) + letters(4)
        name = str(r.choice(["token", "password", "secret", "api_key", "apikey", "passwd", "access_key"]))
        name = name.upper() if r.random() < 0.2 else name
        if r.random() < 0.2:
            return f"AKIA{letters(4).upper()}{digits(2)}{letters(6).upper()}{digits(4)}"
        return str(r.choice([f'{name} = "{value}"', f"{name} = {value}", f'{name}="{value}"', f"{name}={value}", f"{name}: {value}"]))

    def private() -> tuple[str, str]:
        k = int(r.integers(0, 5))
        if k == 4:
            return "secret", secret()
        if k == 0:
            return "email", f"{letters(4)}.{digits(2)}@{letters(5)}{digits(1)}.example.com"
        if k == 1:
            return "ip", ".".join(str(x) for x in r.integers(1, 256, 4))
        if k == 2:
            c = card()
            return "card", c if r.random() < 0.6 else " ".join([c[:4], c[4:8], c[8:12], c[12:]]) if r.random() < 0.6 else "-".join([c[:4], c[4:8], c[8:12], c[12:]])
        a, b, c = digits(3), digits(3), digits(4)
        return "phone", str(r.choice([f"+1 ({a}) {b}-{c}", f"({a}) {b}-{c}", f"+{digits(2)} {a} {b} {c}", f"+1-{a}-{b}-{c}"]))

    def harmless() -> str:
        k = int(r.integers(0, 9))
        return [
            digits(int(r.integers(1, 14))), f"{digits(2)}.{digits(2)}", f"{digits(4)}-{digits(2)}-{digits(2)}", f"{digits(1)}.{digits(1)}.{digits(1)}", f"{letters(3)}{digits(3)}",
            f"commit {hexes(40)}", f"count = {digits(2)}", f"{digits(1)},{digits(3)}", f"@{letters(6)}",
        ][k]

    out = []
    for _ in range(n):
        words, labels = [], []
        for _ in range(int(r.integers(2, 6))):
            x = r.random()
            if x < 0.45:
                kind, s = private()
                new = s.split(" ")
                if r.random() < 0.2:
                    new[-1] += str(r.choice(list(".,;!?#*%"))) * int(r.integers(1, 4))
                words += new
                labels += [kind] * len(new) if kind != "secret" else ["O"] * (len(new) - 1) + [kind]
            elif x < 0.8:
                new = harmless().split(" ")
                words += new
                labels += ["O"] * len(new)
            for _ in range(int(r.integers(1, 5))):
                w = plain()
                words.append(w.capitalize() if r.random() < 0.2 else w)
                labels.append("O")
        out.append((words, labels))
    return out


class ChainField:
    """Linear-chain conditional random field: hashed unary weights and label transitions."""

    def __init__(self):
        self.unary = np.zeros((BUCKETS, len(LABELS)))
        self.trans = np.zeros((len(LABELS), len(LABELS)))

    def fit(self, table: list[tuple[list[str], list[str]]], epochs: int = 6, step: float = 0.2, decay: float = 1e-5) -> ChainField:
        """Maximum likelihood by stochastic gradient; forward and backward passes in log space."""
        data = [(_position_features(w), np.array([LABELS.index(x) for x in y])) for w, y in table if w]
        r = np.random.default_rng(1)
        for epoch in range(epochs):
            rate = step / (1 + epoch)
            for k in r.permutation(len(data)):
                f, y = data[k]
                s = self.unary[f].sum(1)
                n = len(y)
                a, b = s.copy(), np.zeros_like(s)
                for t in range(1, n):
                    z = a[t - 1][:, None] + self.trans
                    m = z.max(0)
                    a[t] += m + np.log(np.exp(z - m).sum(0))
                for t in range(n - 2, -1, -1):
                    z = self.trans + (s[t + 1] + b[t + 1])[None, :]
                    m = z.max(1)
                    b[t] = m + np.log(np.exp(z - m[:, None]).sum(1))
                top = a[-1].max()
                log_z = top + np.log(np.exp(a[-1] - top).sum())
                g = -np.exp(a + b - log_z)
                g[np.arange(n), y] += 1
                np.add.at(self.unary, f.ravel(), np.repeat(rate * g, f.shape[1], axis=0))
                if n > 1:
                    pair = np.exp(a[:-1, :, None] + self.trans[None] + (s + b)[1:, None, :] - log_z)
                    self.trans -= rate * pair.sum(0)
                    np.add.at(self.trans, (y[:-1], y[1:]), rate)
            self.unary *= 1 - decay
        return self

    def decode(self, runs: list[list[str]]) -> list[np.ndarray]:
        """Best labels of each run of words: one Viterbi over all runs of similar length at once."""
        out: list = [None] * len(runs)
        order = sorted(range(len(runs)), key=lambda k: len(runs[k]))
        for at in range(0, len(order), 256):
            part = order[at : at + 256]
            n, m = len(part), max(len(runs[k]) for k in part)
            score = np.zeros((n, m, len(LABELS)))
            for i, k in enumerate(part):
                score[i, : len(runs[k])] = self.unary[_position_features(runs[k])].sum(1)
                for t, w in enumerate(runs[k]):
                    if not _HAS.search(w):
                        score[i, t, 1:] = -1e9
            best, back = score[:, 0], np.zeros((n, m, len(LABELS)), np.int8)
            trail = [best]
            for t in range(1, m):
                z = best[:, :, None] + self.trans[None]
                back[:, t] = z.argmax(1)
                best = z.max(1) + score[:, t]
                trail.append(best)
            for i, k in enumerate(part):
                length = len(runs[k])
                y = np.zeros(length, np.int64)
                y[-1] = trail[length - 1][i].argmax()
                for t in range(length - 1, 0, -1):
                    y[t - 1] = back[i, t, y[t]]
                out[k] = y
        return out


@functools.lru_cache(maxsize=1)
def default_field() -> ChainField:
    return ChainField().fit(training_table())


_EDGE = ".,;:!?\"'#*%&$|"


def added_spans(text: str, base: list[tuple[str, int, int]], field: ChainField) -> list[tuple[str, int, int]]:
    """Spans of the field that touch no base span."""
    return added_batch([(text, base)], field)[0]


def _stretches(text: str) -> list[list[tuple[int, int]]]:
    """Runs of words within REACH of a word with a digit or an @."""
    hot = [m.start() for m in _HAS.finditer(text)]
    if not hot:
        return []
    words = [m.span() for m in _WORD.finditer(text)]
    starts = np.array([s for s, _ in words])
    near = np.unique(np.searchsorted(starts, hot, "right") - 1)
    low, high = np.maximum(near - REACH, 0), np.minimum(near + REACH + 1, len(words))
    runs: list[list[int]] = []
    for a, b in zip(low.tolist(), high.tolist()):
        if runs and a <= runs[-1][1]:
            runs[-1][1] = b
        else:
            runs.append([a, b])
    return [words[a:b] for a, b in runs]


def _plausible(kind: str, s: str) -> bool:
    """What a span must satisfy whatever the field says: four parts of at most 255, enough digits and nothing else in a card, a long enough secret."""
    d = _digits(s)
    if kind == "email":
        return bool(re.fullmatch(r"[^@]+@[^@]+\.[^@]+", s))
    if kind == "ip":
        m = _IP.fullmatch(s)
        return bool(m) and all(len(p.lstrip("0")) < 4 and int(p) <= 255 for p in s.split("."))
    if kind == "card":
        return len(d) + s.count(" ") + s.count("-") == len(s) and (13 <= len(d) <= 19 and luhn(d) or 16 <= len(d) <= 19)
    if kind == "secret":
        return len(s) >= 8 and bool(d)
    return 8 <= len(d) <= 15 and len(d) < len(s)


def added_batch(items: list[tuple[str, list[tuple[str, int, int]]]], field: ChainField) -> list[list[tuple[str, int, int]]]:
    where = [(k, run) for k, (text, _) in enumerate(items) for run in _stretches(text)]
    labels = field.decode([[items[k][0][s:e] for s, e in run] for k, run in where])
    out: list[list] = [[] for _ in items]
    for (k, run), y in zip(where, labels):
        text, base = items[k]
        t = 0
        while t < len(run):
            u = t
            while u + 1 < len(run) and y[u + 1] == y[t]:
                u += 1
            if y[t]:
                s, e = run[t][0], run[u][1]
                while s < e and text[s] in _EDGE:
                    s += 1
                while e > s and text[e - 1] in _EDGE:
                    e -= 1
                kind = LABELS[y[t]]
                if _plausible(kind, text[s:e]) and not any(s < b[2] and b[1] < e for b in base):
                    out[k].append((kind, s, e))
            t = u + 1
    return out


def _joined(spans: list[tuple[str, int, int]]) -> str:
    return ",".join(f"{k}:{s}:{e}" for k, s, e in spans)


def _spans_of(raw: np.ndarray, off: np.ndarray, field: ChainField):
    """(base spans, all spans) of each text. Texts without a digit and an @ are settled by their bytes alone."""
    n = len(off) - 1
    mark = (raw >= 48) & (raw <= 57)
    mark |= raw == 64
    total = np.concatenate([[0], np.cumsum(mark)])
    found = np.flatnonzero(total[off[1:]] > total[off[:-1]])
    base, every, texts = [[] for _ in range(n)], [[] for _ in range(n)], {}
    for k in found.tolist():
        texts[k] = raw[off[k] : off[k + 1]].tobytes().decode("utf-8", "replace")
        base[k] = base_spans(texts[k])
    more = added_batch([(texts[k], base[k]) for k in found.tolist()], field)
    for k, extra in zip(found.tolist(), more):
        every[k] = sorted({*base[k], *extra}, key=lambda x: (FOUND.index(x[0]), x[1], x[2]))
    return base, every, texts


def find_spans(docs: DataFrame, field: ChainField | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Per row: doc_id, counts of base spans by kind, base_sha256, all spans of the base kinds, secrets, n_spans. One pass, no shuffle.

    secrets: the spans of that kind, which only the field finds; n_spans: all spans, secrets too. Null and empty texts
    have no spans: counts 0, digest of the empty string, spans ''. Repeated rows repeat; an empty table gives no rows.
    """
    field = field or default_field()
    sha = hashlib.sha256

    def run(batches):
        for b in batches:
            raw, off = utf8(b.column(1))
            for i, j in blocks(off):
                base, every, _ = _spans_of(raw[off[i] : off[j]], off[i : j + 1] - off[i], field)
                counts = [pa.array([sum(s[0] == kind for s in x) for x in base], pa.int64()) for kind in KINDS]
                of_base = [[x for x in spans if x[0] in KINDS] for spans in every]
                secrets = [[x for x in spans if x[0] not in KINDS] for spans in every]
                texts = [pa.array([sha(_joined(x).encode()).hexdigest() for x in base], pa.string()), *(pa.array([_joined(x) for x in y], pa.string()) for y in (of_base, secrets))]
                yield pa.RecordBatch.from_arrays([b.column(0).slice(i, j - i), *counts, *texts, pa.array([len(x) for x in every], pa.int64())], ["doc_id", *(f"n_{k}" for k in KINDS), "base_sha256", "spans", "secrets", "n_spans"])

    return docs.select(docs[id_col].cast("long").alias("doc_id"), docs[text_col].cast("string").alias("text")).mapInArrow(
        lambda b: released(run(b)), "doc_id long, n_email long, n_ip long, n_card long, n_phone long, base_sha256 string, spans string, secrets string, n_spans long"
    )


def mask(docs: DataFrame, field: ChainField | None = None, text_col: str = "text") -> DataFrame:
    """``docs`` with every span of the text replaced by its kind in angle brackets; all other columns and rows as they are.

    Of spans that overlap, the first to start hides its whole stretch, then what sticks out of the next one goes too,
    without a mark of its own. A null text stays null; repeated rows repeat; an empty table gives no rows.
    """
    field = field or default_field()
    at = docs.columns.index(text_col)

    def hidden(text: str, spans) -> str:
        out, end = [], 0
        for kind, s, e in sorted(spans, key=lambda x: (x[1], -x[2])):
            if s >= end:
                out += [text[end:s], f"<{kind}>"]
            end = max(end, e)
        return "".join([*out, text[end:]])

    def run(batches):
        for b in batches:
            raw, off = utf8(b.column(at))
            changed = {}
            for i, j in blocks(off):
                _, every, texts = _spans_of(raw[off[i] : off[j]], off[i : j + 1] - off[i], field)
                changed |= {i + k: hidden(t, every[k]) for k, t in texts.items() if every[k]}
            if changed:
                is_changed = np.zeros(b.num_rows, bool)
                is_changed[list(changed)] = True
                new = pa.array([changed[k] for k in sorted(changed)], b.column(at).type)
                col = pa.compute.replace_with_mask(b.column(at), pa.array(is_changed), new)
                b = b.set_column(at, b.schema.field(at), col)
            yield b

    return docs.mapInArrow(lambda b: released(run(b)), docs.schema)
