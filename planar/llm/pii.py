"""Personal data: fixed patterns, and a linear-chain conditional random field over word shapes that adds spans.

The field is trained on a small labelled table written by rules below: the four kinds in plain and in disguised
forms, among words and numbers that are none of them. It reads every word of every text and is decoded by Viterbi for
many texts side by side; a very long text is cut, and its parts are joined by their best scores between any two labels.
"""

from __future__ import annotations

import hashlib
import random
import re
from bisect import bisect_left
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

KINDS = ("email", "ip", "card", "phone")
_LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
_DOMAIN = re.compile(r"[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
# a match never begins inside a run of digits: its end takes the whole run, and a failed run fails from any digit
_IP = re.compile(r"(?<![0-9])[0-9]+\.[0-9]+\.[0-9]+\.[0-9]+")
_CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])+")
_PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
_DIGIT = re.compile(r"[0-9]")

Span = tuple[int, int, int]  # start, kind, end


def luhn(digits: str) -> bool:
    total = sum(int(d) for d in digits[::-2])
    return (total + sum(2 * int(d) - 9 * (d > "4") for d in digits[-2::-2])) % 10 == 0


def _digits(text: str) -> str:
    return "".join(c for c in text if "0" <= c <= "9")


def base_spans(text: str) -> list[Span]:
    """Spans of the fixed patterns, by start and then kind. Each kind leftmost and without overlap; linear in the text."""
    spans: list[Span] = []
    at, free = text.find("@"), 0
    while at >= 0:
        start = at
        while start > free and text[start - 1] in _LOCAL:
            start -= 1
        if start < at and (domain := _DOMAIN.match(text, at + 1)):
            free = domain.end()
            spans.append((start, 0, free))
        at = text.find("@", max(at + 1, free))
    if _DIGIT.search(text):
        spans += [(m.start(), 1, m.end()) for m in _IP.finditer(text) if all(len(p.lstrip("0")) <= 3 and int(p.lstrip("0") or 0) <= 255 for p in m[0].split("."))]
        spans += [(m.start(), 2, m.end()) for m in _CARD.finditer(text) if 12 <= len(d := _digits(m[0])) <= 19 and luhn(d)]
        if "+" in text:
            spans += [(m.start(), 3, m.end()) for m in _PHONE.finditer(text) if 9 <= len(_digits(m[0])) <= 15]
    return sorted(spans)


# the field
LABELS = ("O", *(f"{b}-{k}" for k in KINDS for b in "BI"))
_WORD = re.compile(r"\S+")
_LEXICON = frozenset("at dot com org net email write phone call tel fax mobile card visa pay ip host server order id version page token".split())
_TRIM = ".,;:!?\"'"
_PLAIN = re.compile(r"[xX.,;:!?\"']+")
#: Words decoded side by side, words of a text that is decoded in one go, and words whose features are remembered.
BATCH_WORDS, LONG, KNOWN = 1_500_000, 16_384, 500_000


class _Classes(dict):
    """Class of a code point: digit, capital, other letter; anything else stands for itself."""

    def __missing__(self, point: int) -> str:
        c = chr(point)
        self[point] = out = "d" if "0" <= c <= "9" else "X" if c.isupper() else "x" if c.isalpha() else c
        return out


_CLASSES = _Classes()


def _shape(word: str) -> str:
    return re.sub(r"(.)\1{4,}", r"\1\1\1\1+", word.strip(_TRIM).translate(_CLASSES))


def _features(word: str) -> list[str]:
    bare = word.strip(_TRIM)
    digits = _digits(bare)
    inner = bare.strip("[](){}<>").lower()
    out = ["1", "s:" + _shape(word), "c:" + re.sub(r"(.)\1+", r"\1", _shape(word)), f"n:{min(len(digits), 20)}", f"a:{any(c.isalpha() for c in bare)}"]
    if inner in _LEXICON:
        out.append("w:" + inner + ("!" if bare != inner and bare.lower() != inner else ""))
    if "@" in bare:
        out.append("@")
    if 12 <= len(digits) <= 19:
        out.append(f"luhn:{luhn(digits)}")
    return out


def labelled_table(n: int = 900, seed: int = 11) -> list[tuple[list[str], list[int]]]:
    """Sentences as words with labels: the small table that the field learns from."""
    draw = random.Random(seed)
    syllables = "an ber co do en fi ga he in jo ka lo mi no or pa qu re st ti un ve wa xi yo za the of est por".split()
    word = lambda: "".join(draw.choices(syllables, k=draw.randint(1, 4)))
    num = lambda k: "".join(draw.choices("0123456789", k=k))

    def card() -> str:
        head = "4" + num(14)
        return next(head + str(d) for d in range(10) if luhn(head + str(d)))

    def email() -> list[str]:
        user, host, top = word() + draw.choice(["", ".", "_"]) + draw.choice([num(2), word()]), draw.choice([word() + draw.choice(["", num(1)]), word(), "mail", "example"]), draw.choice(["com", "org", "net"])
        at, dot = draw.choice([("[at]", "[dot]"), ("(at)", "(dot)"), ("{at}", "{dot}"), ("<at>", "<dot>")])
        apart = lambda mark: [mark[0], mark[1:-1], mark[-1]]
        return draw.choice(
            [[f"{user}@{host}.{top}"], [user, at, host, dot, top], [user, at, f"{host}.{top}"], [user, "@", f"{host}.{top}"], [f"{user}{at}{host}{dot}{top}"]]
            + [[user, "at", host, "dot", top], [user, "at", host, "dot", top], [user, *apart(at), host, *apart(dot), top]] * 2
        )

    def phone() -> list[str]:
        a, b, c = num(3), num(3), num(4)
        return draw.choice([[f"+1", f"({a})", f"{b}-{c}"], [f"({a})", f"{b}-{c}"], [f"{a}-{b}-{c}"], [f"{a}.{b}.{c}"], [f"+49{num(9)}"], [f"00{num(2)}", a, num(6)]])

    def pan() -> list[str]:
        x = card()
        parts = [x[i : i + 4] for i in range(0, 16, 4)]
        return draw.choice([[x], parts, ["-".join(parts)], [".".join(parts)], ["/".join(parts)]])

    ip = lambda: [".".join(str(draw.randint(1, 255)) for _ in range(4))]
    makers = [email, lambda: draw.choice([ip(), [ip()[0] + ":" + num(4)]]), pan, phone]
    other = [lambda: [num(draw.randint(1, 11))], lambda: [num(16)], lambda: [f"{num(4)}-{num(2)}-{num(2)}"], lambda: [f"v{num(1)}.{num(1)}.{num(2)}"], lambda: ["%s.%s" % (num(3), num(2))], lambda: ["token", "=", f'"{random.Random(draw.random()).randbytes(20).hex()}"'], lambda: ["###", num(16)], lambda: ["@" + word()], lambda: [word() + num(2)], lambda: [num(2) + ":" + num(2)], lambda: ["at", word(), "dot"], lambda: [word(), "at", word()], lambda: ["the", "dot", word()], lambda: ["at", "the", "com"], lambda: ["[", word(), "]"], lambda: [num(4), num(4)], lambda: ["(" + num(4) + ")"], lambda: [num(3) + "-" + num(3)]]
    table = []
    for _ in range(n):
        words: list[str] = []
        labels: list[int] = []
        for _ in range(draw.randint(1, 3)):
            filler = [draw.choice([word(), word(), word().capitalize(), draw.choice(["write", "call", "at", "to"])]) for _ in range(draw.randint(1, 5))]
            words += filler
            labels += [0] * len(filler)
            if draw.random() < 0.6:
                kind = draw.randrange(4)
                span = makers[kind]()
                if kind == 2 and span[0].startswith("4") and len(_digits("".join(span))) == 16 or kind != 2:
                    labels += [1 + 2 * kind] + [2 + 2 * kind] * (len(span) - 1)
                    words += span
            else:
                span = draw.choice(other)()
                if "".join(span).isdigit() and len("".join(span)) >= 12 and luhn("".join(span)):
                    continue
                words += span
                labels += [0] * len(span)
        tail = 1 + (-len(words) - 1) % 8  # few different lengths, so that many sentences are fitted side by side
        words += [word() + draw.choice(["", ".", ","]) for _ in range(tail)]
        labels += [0] * tail
        table.append((words, labels))
    return table


class Field:
    """Weights of features and transitions; fitted by the likelihood's gradient, decoded by Viterbi."""

    def __init__(self, table: list[tuple[list[str], list[int]]], steps: int = 90, rate: float = 0.25, decay: float = 1e-3):
        self.index: dict[str, int] = {}
        for words, _ in table:
            for f in self._contexts(words):
                for name in f:
                    self.index.setdefault(name, len(self.index))
        k = len(LABELS)
        self.emit, self.move = np.zeros((len(self.index), k)), np.zeros((k, k))
        groups: dict[int, list[int]] = {}
        for i, (words, _) in enumerate(table):
            groups.setdefault(len(words), []).append(i)
        data = []
        for length, members in groups.items():
            rows, columns = self._cells([table[i][0] for i in members])
            data.append((len(members), length, rows, columns, np.array([table[i][1] for i in members])))
        state = [np.zeros_like(self.emit), np.zeros_like(self.move)]
        for _ in range(steps):
            grads = [decay * len(table) * self.emit, decay * len(table) * self.move]
            for m, length, rows, columns, gold in data:
                scores = self._scores(rows, columns, m * length).reshape(m, length, k)
                node, edge = _marginals(scores, self.move)
                node[np.arange(m)[:, None], np.arange(length)[None, :], gold] -= 1
                np.add.at(edge, (gold[:, :-1], gold[:, 1:]), -1)
                flat = node.reshape(-1, k)
                for label in range(k):
                    grads[0][:, label] += np.bincount(columns, flat[rows, label], len(self.index))
                grads[1] += edge
            for weights, grad, past in zip((self.emit, self.move), grads, state):
                past += grad * grad
                weights -= rate * grad / np.sqrt(past + 1e-8)

    @staticmethod
    def _contexts(words: list[str]) -> list[list[str]]:
        """Features of each word, of its neighbours, and which known words stand two away."""
        own = [_features(w) for w in words]
        ends = [["edge"], *own, ["edge"]]
        named = [[], [], *([f for f in x if f.startswith("w:")] for x in own), [], []]
        return [
            [*mine, *("<" + f for f in before), *(">" + f for f in after), *("<<" + f for f in named[i]), *(">>" + f for f in named[i + 4])]
            for i, (before, mine, after) in enumerate(zip(ends, own, ends[2:]))
        ]

    def _cells(self, sentences: list[list[str]]) -> tuple[np.ndarray, np.ndarray]:
        cells = [(row, self.index[f]) for row, names in enumerate(f for s in sentences for f in self._contexts(s)) for f in names if f in self.index]
        both = np.array(cells, np.int64).reshape(-1, 2)
        return both[:, 0], both[:, 1]

    def _scores(self, rows: np.ndarray, columns: np.ndarray, n: int) -> np.ndarray:
        out = np.zeros((n, len(LABELS)))
        for label in range(len(LABELS)):
            out[:, label] = np.bincount(rows, self.emit[columns, label], n)
        return out

    def decode(self, sentences: list[list[str]]) -> list[np.ndarray]:
        """Best labels of the words of each text. No span runs into a text's start."""
        return Decoder(self).decode(sentences)


class Decoder:
    """Scores of words by their features, kept from one batch to the next, and Viterbi over many texts at a time."""

    def __init__(self, field: Field):
        self.field, k = field, len(LABELS)
        inside = np.array([name.startswith("I") for name in LABELS])
        self.move = field.move.astype(np.float32)
        for b in np.flatnonzero(inside):
            self.move[[a for a in range(k) if a not in (b, b - 1)], b] = -1e9
        self.start = np.where(inside, -1e9, 0).astype(np.float32)
        self.kinds: dict[tuple[str, ...], int] = {}
        self.words: dict[str, int] = {}
        self.plain: dict[str, int] = {}
        self.rows: list[np.ndarray] = []
        self._kind(("edge",))
        self.table = np.stack(self.rows)

    def _kind(self, names: tuple[str, ...]) -> int:
        """Number of a set of features; its scores for the word itself, for the next one and for the one before."""
        if (at := self.kinds.get(names)) is None:
            index, emit = self.field.index, self.field.emit
            sums = [np.sum([emit[index[mark + f]] for f in names if mark + f in index] or [np.zeros(len(LABELS))], axis=0) for mark in ("", "<", ">", "<<", ">>")]
            at = self.kinds[names] = len(self.rows)
            self.rows.append(np.stack(sums).astype(np.float32))
        return at

    def _numbers(self, words: list[str]) -> np.ndarray:
        found = list(map(self.words.get, words))
        new: dict[str, int] = {}
        for i, at in enumerate(found):
            if at is None:
                word = words[i]
                if (at := new.get(word)) is None:
                    # letters and marks alone: all that counts is their classes
                    code = word.translate(_CLASSES)
                    if _PLAIN.fullmatch(code) and word.strip(_TRIM).lower() not in _LEXICON:
                        if (at := self.plain.get(code)) is None:
                            at = self.plain[code] = self._kind(tuple(_features(word)))
                    else:
                        at = self._kind(tuple(_features(word)))
                    new[word] = at
                found[i] = at
        if len(self.words) + len(new) > KNOWN:
            self.words, self.plain = {}, {}
        self.words |= {w: at for w, at in new.items() if len(w) <= 64}
        if len(self.rows) > len(self.table):
            self.table = np.stack(self.rows)
        return np.array(found, np.int64)

    def scores(self, words: list[str], starts: np.ndarray, lengths: np.ndarray) -> np.ndarray:
        """Score of each word and label, its neighbours' features included; 0 is the kind of a text's edge."""
        kind = self._numbers(words)
        before, after = np.r_[0, kind[:-1]], np.r_[kind[1:], 0]
        before[starts], after[starts + lengths - 1] = 0, 0
        out = self.table[kind, 0]
        out += self.table[before, 1]
        out += self.table[after, 2]
        # few words have anything to say to those two away
        for column, near, step in ((3, before, -2), (4, after, 2)):
            told = np.flatnonzero(self.table[:, column].any(axis=1))
            at = np.flatnonzero(np.isin(kind, told)) - step
            at = at[(at >= 0) & (at < len(kind))]
            middle = at + step // 2
            inner = (near[at] == kind[middle]) & (near[middle] == kind[at + step])  # no edge between
            out[at[inner]] += self.table[kind[at[inner] + step], column]
        return out

    def decode(self, texts: list[list[str]]) -> list[np.ndarray]:
        """Best labels of the words of each text."""
        found: list[np.ndarray] = [np.empty(0, np.int64)] * len(texts)
        part: list[int] = []
        size = 0
        for i in [*(i for i, t in enumerate(texts) if t), None]:
            if part and (i is None or size + len(texts[i]) > BATCH_WORDS):
                for j, labels in zip(part, self._together([texts[j] for j in part])):
                    found[j] = labels
                part, size = [], 0
            if i is not None:
                part.append(i)
                size += len(texts[i])
        return found

    def _together(self, texts: list[list[str]]) -> list[np.ndarray]:
        lengths = np.array([len(t) for t in texts])
        starts = np.cumsum(lengths) - lengths
        scores = self.scores([w for t in texts for w in t], starts, lengths)
        labels = np.zeros(len(scores), np.int64)
        short = lengths <= LONG
        free = np.zeros(len(LABELS), np.float32)
        if short.any():
            n = int(short.sum())
            self._viterbi(scores, starts[short], lengths[short], np.tile(self.start, (n, 1)), np.tile(free, (n, 1)), labels)
        for start, length in zip(starts[~short].tolist(), lengths[~short].tolist()):
            self._cut_text(scores, start, length, labels)
        return [labels[a : a + n] for a, n in zip(starts.tolist(), lengths.tolist())]

    def _cut_text(self, scores: np.ndarray, start: int, length: int, labels: np.ndarray) -> None:
        """A long text in parts. The best score of each part from every label before it to every label at its end
        joins the parts; with the labels at the cuts known, each part is decoded by itself. The result is the same."""
        k = len(LABELS)
        starts = np.arange(start, start + length, max(64, int(length**0.5)))
        lengths = np.diff(np.r_[starts, start + length])
        best = self.start + scores[start]
        entries = np.repeat(starts, k)
        first = np.tile(self.move, (len(starts), 1))
        ends = self._viterbi(scores, entries, np.repeat(lengths, k), first, None, None).reshape(len(starts), k, k)
        best = self._viterbi(scores, starts[:1], lengths[:1], self.start[None], None, None)[0]
        backs = []
        for through in ends[1:]:
            paths = best[:, None] + through
            backs.append(paths.argmax(axis=0))
            best = paths.max(axis=0)
        last = [int(best.argmax())]
        for back in reversed(backs):
            last.append(int(back[last[-1]]))
        last.reverse()  # label at the end of each part
        enter = np.stack([self.start, *self.move[last[:-1]]])
        leave = np.full((len(starts), k), -1e30, np.float32)
        leave[np.arange(len(starts)), last] = 0
        self._viterbi(scores, starts, lengths, enter, leave, labels)

    def _viterbi(self, scores, starts, lengths, enter, leave, labels):
        """Sequences side by side, longest first, so that those still running stand in front. `enter` and `leave` are
        added at both ends. Fills `labels`, or gives the scores at the ends where it is None."""
        order = np.argsort(-lengths, kind="stable")
        at, sizes = starts[order], lengths[order]
        running = np.searchsorted(-sizes, -np.arange(1, sizes[0] + 1), "right")  # sequences of at least so many words
        best = scores[at] + enter[order]
        ends = np.empty_like(best)
        backs: list[np.ndarray] = []
        for t in range(1, int(sizes[0])):
            n = int(running[t])
            ends[n : len(best)] = best[n:]
            most = best[:n, :1] + self.move[0]
            back = np.zeros(most.shape, np.uint8)
            for label in range(1, len(LABELS)):
                path = best[:n, label : label + 1] + self.move[label]
                if labels is not None:
                    back[path > most] = label
                np.maximum(most, path, out=most)
            best = most + scores[at[:n] + t]
            if labels is not None:
                backs.append(back)
        ends[: len(best)] = best
        if labels is None:
            out = np.empty_like(ends)
            out[order] = ends
            return out
        now = (ends + leave[order]).argmax(axis=1)
        for t in range(int(sizes[0]) - 1, -1, -1):
            n = int(running[t])
            labels[at[:n] + t] = now[:n]
            if t:
                now[:n] = backs[t - 1][np.arange(n), now[:n]]
        return None


def _marginals(scores: np.ndarray, move: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Probabilities of labels at each place, and of neighbouring labels summed over places."""
    m, length, k = scores.shape
    seen, step = np.exp(scores - scores.max(axis=2, keepdims=True)), np.exp(move - move.max())
    ahead, back = np.empty((m, length, k)), np.ones((m, length, k))  # scaled to sum to one at every place
    ahead[:, 0] = seen[:, 0] / seen[:, 0].sum(axis=1, keepdims=True)
    for t in range(1, length):
        now = ahead[:, t - 1] @ step * seen[:, t]
        ahead[:, t] = now / now.sum(axis=1, keepdims=True)
    edge = np.zeros((k, k))
    for t in range(length - 1, 0, -1):
        told = seen[:, t] * back[:, t]
        now = told @ step.T
        weight = (ahead[:, t - 1] * now).sum(axis=1, keepdims=True)
        edge += (ahead[:, t - 1] / weight).T @ told * step
        back[:, t - 1] = now / now.sum(axis=1, keepdims=True)
    node = ahead * back
    return node / node.sum(axis=2, keepdims=True), edge


@lru_cache(maxsize=1)
def trained() -> Field:
    return Field(labelled_table())


def _plausible(kind: int, text: str) -> bool:
    digits = _digits(text)
    if kind == 0:
        return bool(re.search(r"@|[\[({<]\s*at\s*[\])}>]|\sat\s.*\sdot\s", text, re.IGNORECASE | re.DOTALL)) and bool(re.search(r"[A-Za-z0-9]$", text))
    if kind == 1:
        parts = re.findall(r"[0-9]+", text)[:4]
        return len(parts) == 4 and all(int(p) <= 255 for p in parts)
    return 12 <= len(digits) <= 19 and luhn(digits) if kind == 2 else 9 <= len(digits) <= 15


def added_spans(texts: list[str], base: list[list[Span]], decoder: Decoder) -> list[list[Span]]:
    """Spans that the field finds beside the base ones."""
    words = [t.split() for t in texts]
    out: list[list[Span]] = [[] for _ in texts]
    for i, labels in enumerate(decoder.decode(words)):
        named = np.flatnonzero(labels)
        if not len(named):
            continue
        text, taken = texts[i], [(s, e) for s, _, e in base[i]]
        places = [(m.start(), m.end()) for m in _WORD.finditer(text)]
        opens = named[(labels[named] % 2 == 1) | np.r_[True, named[1:] != named[:-1] + 1]]
        for first, stop in zip(opens.tolist(), [*opens[1:].tolist(), len(labels)]):
            kind, last = (int(labels[first]) - 1) // 2, first
            while last + 1 < stop and labels[last + 1] == 2 + 2 * kind:
                last += 1
            start, end = places[first][0], places[last][1]
            while start < end and text[start] in _TRIM:
                start += 1
            while end > start and text[end - 1] in _TRIM:
                end -= 1
            if _plausible(kind, text[start:end]):
                out[i].append((start, kind, end))
        out[i] = _apart(out[i], sorted(taken))
    return out


def _apart(spans: list[Span], taken: list[tuple[int, int]]) -> list[Span]:
    """Those of `spans` (in order, without overlap) that meet none of the taken ranges."""
    starts, reach, most = [s for s, _ in taken], [], 0
    for _, e in taken:
        most = max(most, e)
        reach.append(most)
    kept = []
    for start, kind, end in spans:
        before = bisect_left(starts, end)  # ranges that begin before the end of the span
        if not before or reach[before - 1] <= start:
            kept.append((start, kind, end))
    return kept


def _listed(spans: list[Span]) -> str:
    return ",".join(f"{KINDS[k]}:{s}:{e}" for s, k, e in sorted(spans))


def _parts(lengths: list[int], room: int = 16_000_000) -> Iterator[slice]:
    """Texts whose words are listed at once: so many characters, or one longer text."""
    first, total = 0, 0
    for i, n in enumerate([*lengths, None]):
        if n is None or total and total + n > room:
            if first < i:
                yield slice(first, i)
            first, total = i, 0
        total += n or 0


def find(docs: DataFrame) -> DataFrame:
    """doc_id, counts of the base spans, base_sha256, spans: one row per row of `docs`.

    Null and empty texts have no spans. Offsets are code points, ends exclusive. Repeated rows get equal answers;
    other columns are not looked at.
    """
    field = docs.sparkSession.sparkContext.broadcast(trained())

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        decoder = Decoder(field.value)
        for batch in batches:
            texts = [t or "" for t in batch.column("text").to_pylist()]
            base = [base_spans(t) for t in texts]
            more = [spans for part in _parts([len(t) for t in texts]) for spans in added_spans(texts[part], base[part], decoder)]
            counts = [pa.array([sum(k == kind for _, k, _ in b) for b in base], pa.int64()) for kind in range(4)]
            sha = pa.array([hashlib.sha256(_listed(b).encode()).hexdigest() for b in base], pa.string())
            spans = pa.array([_listed(b + m) for b, m in zip(base, more)], pa.string())
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), *counts, sha, spans], names=["doc_id", *(f"n_{k}" for k in KINDS), "base_sha256", "spans"])

    kind = docs.schema["doc_id"].dataType.simpleString()
    return docs.select("doc_id", "text").mapInArrow(work, f"doc_id {kind}, n_email long, n_ip long, n_card long, n_phone long, base_sha256 string, spans string")
