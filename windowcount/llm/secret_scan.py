"""Secret scans: fixed patterns, and probabilistic automata inferred from labelled credentials.

Grammar inference.  For every credential format a prefix tree of labelled examples is built and its states are merged when
their outgoing and ending frequencies are statistically compatible (Hoeffding bounds, checked down the tree), in the order
of a red-blue search.  The result is a probabilistic automaton.  Symbols are the characters themselves while they lie in the
prefix that all examples share, and character classes behind it.  One more automaton is inferred from ordinary long words,
paths, addresses and numbers.  A candidate is any run of credential characters of at least `SHORTEST`; its score is the
log2 likelihood ratio of the best format against ordinary text.  Examples are made by a fixed rule from public format
descriptions (`labelled_examples`), so nothing secret is stored.

Inside a run every occurrence of a format's literal starts a walk through its automaton, which may end at any cut (`. / - _ + =`
or the run's end), at any length where examples ended and else within their lengths; formats without a literal are sought between cuts at their own length.
Overlapping credentials of a run are one span.

Spans found by the fixed patterns stay as they are; a credential inside one adds nothing, one that reaches beyond is kept.

Defined results: null or empty text has no spans.  Repeated rows: each by itself.  Empty table: empty result.
"""

from __future__ import annotations

import math
import random
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ._common import documents, extended, per_worker, plain, ship

KINDS = ("assign", "access", "hex", "grammar")
SHORTEST = 16
EXAMPLES = 400  # of each format
ALPHA = 0.05  # of the Hoeffding bound
MIN_BITS = 16.0  # likelihood ratio a candidate needs
BITS_PER_CHAR = 0.35  # and by its length
MISSING = -12.0  # bits of a move that no example made, in formats known by their prefix
ORDINARY_MISSING = -9.0  # the same in ordinary text
MOST_MISSED = 8  # such moves one after the other, inside a run
_CUTS = "./-_+="
_ASSIGN = re.compile(r"(?i:password|passwd|secret|token|api_?key)[\"']?\x20*[:=]\x20*[\"']?([A-Za-z0-9+/_.=-]+)", re.ASCII)
_HINTS = ("password", "passwd", "secret", "token", "apikey", "api_key")
_ACCESS = re.compile(r"AKIA[A-Z0-9]+")
_HEX = re.compile(r"[0-9a-f]{16,}")  # runs are maximal, so the length may be asked at once
_CANDIDATE = re.compile(r"[A-Za-z0-9_+/.\-]{16,}={0,2}")
_UPPER, _LOWER, _DIGIT = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz", "0123456789"
_ALNUM = _UPPER + _LOWER + _DIGIT
_CLASS = {**{ord(c): "U" for c in _UPPER}, **{ord(c): "l" for c in _LOWER}, **{ord(c): "h" for c in "abcdef"}, **{ord(c): "d" for c in _DIGIT}}
# Public credential formats as (name, [(alphabet, shortest, longest) or literal text, ...]).
FORMATS = [
    ("cloud_access_key", ["AKIA", (_UPPER + "234567", 16, 16)]),
    ("cloud_secret_key", [(_ALNUM + "+/", 40, 40)]),
    ("code_host_token", ["ghp_", (_ALNUM, 36, 36)]),
    ("code_host_app_token", ["ghs_", (_ALNUM, 36, 36)]),
    ("code_host_fine_token", ["github_pat_", (_ALNUM, 22, 22), "_", (_ALNUM, 59, 59)]),
    ("pipeline_token", ["glpat-", (_ALNUM + "_-", 20, 20)]),
    ("chat_token", ["xoxb-", (_DIGIT, 11, 13), "-", (_DIGIT, 11, 13), "-", (_ALNUM, 24, 24)]),
    ("chat_user_token", ["xoxp-", (_DIGIT, 11, 13), "-", (_DIGIT, 11, 13), "-", (_DIGIT, 11, 13), "-", (_DIGIT + "abcdef", 32, 32)]),
    ("payment_key", ["sk_live_", (_ALNUM, 24, 34)]),
    ("payment_test_key", ["sk_test_", (_ALNUM, 24, 34)]),
    ("map_key", ["AIza", (_ALNUM + "_-", 35, 35)]),
    ("mail_key", ["SG.", (_ALNUM + "_-", 22, 22), ".", (_ALNUM + "_-", 43, 43)]),
    ("package_token", ["npm_", (_ALNUM, 36, 36)]),
    ("signed_token", ["eyJ", (_ALNUM + "_-", 17, 40), ".eyJ", (_ALNUM + "_-", 20, 90), ".", (_ALNUM + "_-", 43, 43)]),
]


def labelled_examples(n: int = EXAMPLES) -> dict[str, list[str]]:
    """Format name -> examples, by a fixed seed; "" names ordinary text."""
    rnd = random.Random(20)
    out = {}
    for name, parts in FORMATS:
        out[name] = ["".join(p if isinstance(p, str) else "".join(rnd.choice(p[0]) for _ in range(rnd.randint(p[1], p[2]))) for p in parts) for _ in range(n)]
    syllables = ["tion", "ver", "ein", "ment", "the", "re", "an", "ing", "ou", "der", "con", "ci", "ra", "lo", "st", "be", "ge", "ich", "au", "pro"]
    plain_text = []

    def word(least: int) -> str:
        w = ""
        while len(w) < least:
            w += rnd.choice(syllables)
        return w

    for i in range(8 * n):
        w = word(rnd.randint(16, 30))
        kind = i % 8
        if kind == 0:
            w = w.capitalize()
        elif kind == 1:
            w = "_".join(word(4) for _ in range(rnd.randint(3, 6)))
        elif kind == 2:
            w = "/".join(word(4) for _ in range(rnd.randint(3, 7))) + rnd.choice([".html", ".py", f"/{rnd.randint(1, 2030)}"])
        elif kind == 3:
            w = ".".join([word(4), word(5) + str(rnd.randint(1, 99)), word(5), rnd.choice(["com", "org", "net"])])
        elif kind == 4:
            w = "".join(word(4).capitalize() for _ in range(rnd.randint(3, 6)))
        elif kind == 5:
            w = "-".join(rnd.choice([word(4), str(rnd.randint(1, 3000)), word(3).capitalize()]) for _ in range(rnd.randint(4, 8)))
        elif kind == 6:
            w = w.upper() if rnd.random() < 0.5 else "".join(rnd.choice(_DIGIT + ".-") for _ in range(rnd.randint(16, 24)))
        plain_text.append(w)
    out[""] = plain_text
    return out


class Automaton:
    """A probabilistic automaton by state merging over a prefix tree."""

    def __init__(self, examples: list[str], alpha: float = ALPHA):
        self.head = _shared(examples)
        self.shortest, self.longest = min(map(len, examples)), max(map(len, examples))
        self.next: list[dict[str, int]] = [{}]
        self.count: list[dict[str, int]] = [{}]
        self.ends, self.visits = [0], [0]
        for e in examples:
            at = 0
            self.visits[0] += 1
            for s in self.symbols(e):
                self.count[at][s] = self.count[at].get(s, 0) + 1
                if s not in self.next[at]:
                    self.next[at][s] = len(self.next)
                    self.next.append({})
                    self.count.append({})
                    self.ends.append(0)
                    self.visits.append(0)
                at = self.next[at][s]
                self.visits[at] += 1
            self.ends[at] += 1
        self._bound = math.sqrt(0.5 * math.log(2 / alpha))
        self._merge_states()
        self._keep_reachable()
        self._finish()

    def symbols(self, text: str) -> str:
        h = len(self.head)
        return text[:h] + text[h:].translate(_CLASS)

    def _differ(self, f1: int, n1: int, f2: int, n2: int) -> bool:
        return n1 > 0 and n2 > 0 and abs(f1 / n1 - f2 / n2) > self._bound * (n1**-0.5 + n2**-0.5)

    def _compatible(self, a: int, b: int) -> bool:
        stack = [(a, b)]
        seen = set()
        while stack:
            a, b = stack.pop()
            if (a, b) in seen:
                continue
            seen.add((a, b))
            na, nb = self.visits[a], self.visits[b]
            if self._differ(self.ends[a], na, self.ends[b], nb):
                return False
            for s in self.count[a].keys() | self.count[b].keys():
                if self._differ(self.count[a].get(s, 0), na, self.count[b].get(s, 0), nb):
                    return False
                if s in self.next[a] and s in self.next[b]:
                    stack.append((self.next[a][s], self.next[b][s]))
        return True

    def _fold(self, into: int, state: int) -> None:
        """Add a subtree's counts to a state, states met on the way included."""
        stack = [(into, state)]
        while stack:
            a, b = stack.pop()
            self.ends[a] += self.ends[b]
            self.visits[a] += self.visits[b]
            for s, n in self.count[b].items():
                self.count[a][s] = self.count[a].get(s, 0) + n
                if s in self.next[a]:
                    stack.append((self.next[a][s], self.next[b][s]))
                else:
                    self.next[a][s] = self.next[b][s]

    def _merge_states(self) -> None:
        red, depth = [0], {0: 0}
        todo = [(0, s) for s in sorted(self.next[0])]
        while todo:
            parent, s = todo.pop(0)
            state = self.next[parent][s]
            if state in depth:
                continue
            level = depth[parent] + 1
            # states of the shared prefix stay apart: the literal text is part of the format
            target = next((r for r in red if min(depth[r], level) >= len(self.head) and self._compatible(r, state)), None)
            if target is None:
                red.append(state)
                depth[state] = level
                todo += [(state, x) for x in sorted(self.next[state])]
            else:
                self.next[parent][s] = target
                self._fold(target, state)
                todo += [(r, x) for r in red for x in sorted(self.next[r]) if self.next[r][x] not in depth and (r, x) not in todo]
        self.states = len(red)

    def _keep_reachable(self) -> None:
        """The prefix tree's states that were merged away go: of thousands a few are left."""
        number, order = {0: 0}, [0]
        for state in order:
            for to in self.next[state].values():
                if to not in number:
                    number[to] = len(order)
                    order.append(to)
        self.next = [{s: number[to] for s, to in self.next[state].items()} for state in order]
        self.count, self.ends, self.visits = ([table[state] for state in order] for table in (self.count, self.ends, self.visits))

    def _finish(self) -> None:
        sizes = {"U": 26, "l": 20, "h": 6, "d": 10}
        self.cost: list[dict[str, tuple[int, float]]] = []
        self.stop: list[float] = []
        for i, moves in enumerate(self.next):
            total = self.visits[i] + 0.5
            self.cost.append({s: (t, math.log2(max(self.count[i].get(s, 0), 0.5) / total) - math.log2(sizes.get(s, 1))) for s, t in moves.items()})
            self.stop.append(math.log2(max(self.ends[i], 0.05) / total))

    def bits(self, symbols: str, floor: float | None = None) -> float:
        """log2 likelihood; a missing move costs `floor` and stays, or ends it with -infinity."""
        at, total = 0, 0.0
        for s in symbols:
            move = self.cost[at].get(s)
            if move is None:
                if floor is None:
                    return -math.inf
                total += floor
                continue
            at = move[0]
            total += move[1]
        return total + self.stop[at]


def _shared(examples: list[str]) -> str:
    low, high = min(examples), max(examples)
    n = next((i for i, (a, b) in enumerate(zip(low, high)) if a != b), min(len(low), len(high)))
    return low[:n] if n >= 3 else ""


class Grammar:
    """One automaton a format, and one of ordinary text."""

    def __init__(self, examples: dict[str, list[str]]):
        self.formats = {name: Automaton(e) for name, e in examples.items() if name}
        self.ordinary = Automaton(examples[""])

    def score(self, text: str) -> tuple[str | None, float]:
        """The likeliest format and its likelihood ratio against ordinary text, in bits."""
        best, bits = None, -math.inf
        for name, a in self.formats.items():
            if a.head and not text.startswith(a.head) or not a.shortest <= len(text) <= a.longest:
                continue
            found = a.bits(a.symbols(text), floor=MISSING if a.head else None)
            if found > bits:
                best, bits = name, found
        if best is None:
            return None, -math.inf
        return best, bits - self.ordinary.bits(self.ordinary.symbols(text), floor=ORDINARY_MISSING)

    def accepts(self, text: str) -> str | None:
        name, bits = self.score(text)
        return name if bits >= max(MIN_BITS, BITS_PER_CHAR * len(text)) else None


    def tokens(self, run: str) -> list[tuple[float, int, int, str]]:
        """(bits, start, end, format) of credentials inside a run of credential characters, one end of each start."""
        out = []
        for name, a in self.formats.items():
            if a.head:
                if a.head in run:
                    out += [(bits, start, end, name) for start, (bits, end) in self._headed(a, run).items()]
            else:
                out += [(bits, start, end, name) for bits, start, end in self._headless(a, run)]
        return out

    def _headed(self, a: Automaton, run: str) -> dict[int, tuple[float, int]]:
        """Every occurrence of the literal starts a walk; of walks that meet in one state three go on at most.  Of a walk's ends the last with the fewest missing moves counts: a dash inside a token is no end."""
        classes, o = run.translate(_CLASS), self.ordinary
        h = len(a.head)
        best: dict[int, tuple[int, float, int]] = {}
        live: dict[tuple[int, int], list[tuple[float, int, int, int]]] = {}  # by state: bits, start, missing moves on end, in all
        start = run.find(a.head)
        at = start + h
        while at <= len(run) and (live or start >= 0):
            if not live:
                at = start + h
            if start >= 0 and start + h == at:
                state = ordinary = 0
                bits = 0.0
                for c, k in zip(a.head, classes[start:at]):
                    state, gain = a.cost[state][c]
                    ordinary, loss = o.cost[ordinary].get(k, (ordinary, ORDINARY_MISSING))
                    bits += gain - loss
                live.setdefault((state, ordinary), []).append((bits, start, 0, 0))
                start = run.find(a.head, start + 1)
            if _is_cut(run, at):
                for (state, ordinary), walks in live.items():
                    for bits, first, _, missing in walks:
                        total = bits + a.stop[state] - o.stop[ordinary]
                        # beyond the examples' lengths only where examples ended
                        if at - first >= a.shortest and (a.ends[state] or at - first <= a.longest) and total >= max(MIN_BITS, BITS_PER_CHAR * (at - first)) and missing <= best.get(first, (missing,))[0]:
                            best[first] = missing, total, at
            if at == len(run):
                break
            k, moved = classes[at], {}
            for (state, ordinary), walks in live.items():
                move = a.cost[state].get(k)
                to, gain = move or (state, MISSING)
                ordinary, loss = o.cost[ordinary].get(k, (ordinary, ORDINARY_MISSING))
                for bits, first, missed, missing in walks:
                    missed = 0 if move else missed + 1
                    if missed <= MOST_MISSED:
                        moved.setdefault((to, ordinary), []).append((bits + gain - loss, first, missed, missing + (move is None)))
            live = {}
            for key, walks in moved.items():
                if len(walks) > 1:  # the earliest, the one with the most bits, the one nearest to the bound by length: time stays linear
                    walks = list({min(walks, key=lambda w: w[1]), max(walks, key=lambda w: w[0]), max(walks, key=lambda w: w[0] + BITS_PER_CHAR * w[1])})
                live[key] = walks
            at += 1
        return {first: (total, end) for first, (_, total, end) in best.items()}

    def _headless(self, a: Automaton, run: str) -> list[tuple[float, int, int]]:
        """Stretches of the format's length between cuts.  What adjoins one behind a slash must be ordinary itself: long runs of random characters hold slashes too."""
        out = []
        for start in range(len(run) - a.shortest + 1):
            if not _is_cut(run, start):
                continue
            for end in range(start + a.shortest, min(len(run), start + a.longest) + 1):
                if not _is_cut(run, end):
                    continue
                word = run[start:end]
                bits = a.bits(a.symbols(word)) - self.ordinary.bits(self.ordinary.symbols(word), floor=ORDINARY_MISSING)
                if bits >= max(MIN_BITS, BITS_PER_CHAR * len(word)) and self._plain(a, _piece(run[max(0, start - a.longest) : start][::-1])[::-1]) and self._plain(a, _piece(run[end : end + a.longest])):
                    out.append((bits, start, end))
        return out

    def _plain(self, a: Automaton, piece: str) -> bool:
        """No more likely a part of the format than ordinary text."""
        letters = piece.strip("/+")
        return not letters or sum(map(self._step, letters, letters[1:])) * 3 < len(letters)

    @staticmethod
    def _step(x: str, y: str) -> bool:
        """A change between capitals, small letters and digits that words do not make."""
        kind = lambda c: "U" if c in _UPPER else "l" if c in _LOWER else "d"
        return kind(x) != kind(y) and (kind(x), kind(y)) != ("U", "l")


def _is_cut(run: str, at: int) -> bool:
    return at in (0, len(run)) or run[at] in _CUTS or run[at - 1] in _CUTS


def _piece(text: str) -> str:
    """The characters up to the first that no random key has."""
    return re.match(r"[A-Za-z0-9+/]*", text).group()


def grammar() -> Grammar:
    return Grammar(labelled_examples())


def base_spans(text: str) -> list[tuple[int, int, str]]:
    """(start, end, kind) of the fixed patterns."""
    out = []
    low = text.lower()
    if any(h in low for h in _HINTS):
        out += [(m.start(), m.end(), "assign") for m in _ASSIGN.finditer(text) if m.end(1) - m.start(1) >= 12]
    if "AKIA" in text:
        out += [(m.start(), m.end(), "access") for m in _ACCESS.finditer(text) if m.end() - m.start() >= 18]
    return out + [(m.start(), m.end(), "hex") for m in _HEX.finditer(text)]


def all_spans(text: str, model: Grammar) -> list[tuple[int, int, str, str]]:
    """(start, end, kind, format), by start and kind."""
    spans = [(a, b, k, "") for a, b, k in base_spans(text)]
    base = list(spans)
    for m in _CANDIDATE.finditer(text):
        run = m.group()
        found = model.tokens(run)
        # a sentence's full stop is no part of a candidate
        stripped = run.strip(".-/")
        if len(stripped) >= SHORTEST:
            name, bits = model.score(stripped)
            if bits >= max(MIN_BITS, BITS_PER_CHAR * len(stripped)):
                found.append((bits, run.index(stripped), run.index(stripped) + len(stripped), name))
        taken: list[tuple[float, int, int, str]] = []
        for bits, a, b, name in sorted(found, key=lambda f: f[1]):
            if taken and a < taken[-1][2]:  # overlapping ones are one span, by the name of the likeliest
                other = taken.pop()
                bits, name = max((other[0], other[3]), (bits, name), key=lambda f: f[0])
                a, b = other[1], max(other[2], b)
            taken.append((bits, a, b, name))
        for _, a, b, name in taken:
            a, b = m.start() + a, m.start() + b
            if not any(x <= a and b <= y for x, y, *_ in base):
                spans.append((a, b, "grammar", name))
    return sorted(spans, key=lambda s: (s[0], KINDS.index(s[2])))


_SPAN = pa.struct([("kind", pa.string()), ("start", pa.int64()), ("end", pa.int64()), ("format", pa.string())])


def scan(docs: DataFrame) -> DataFrame:
    """docs with `secrets array<struct<kind, start, end, format>>`; offsets in code points, end exclusive."""
    ship(docs.sparkSession)
    names = [c for c in docs.columns if c != "secrets"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = per_worker("secret grammar", grammar)
        for batch in batches:
            found = [[{"kind": k, "start": a, "end": b, "format": f} for a, b, k, f in all_spans(t.as_py() or "", model)] for t in batch.column("text")]
            yield pa.RecordBatch.from_arrays([*[batch.column(c) for c in names], pa.array(found, pa.list_(_SPAN))], names=[*names, "secrets"])

    kept = docs.select([f"`{c}`" for c in names])
    return kept.mapInArrow(run, extended(kept.schema, "secrets array<struct<kind: string, start: bigint, `end`: bigint, format: string>>"))


def redact(docs: DataFrame, mark: str = "<secret>") -> DataFrame:
    """docs' columns with every secret replaced by a mark, and n_secrets."""
    ship(docs.sparkSession)
    names = [c for c in docs.columns if c != "n_secrets"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = per_worker("secret grammar", grammar)
        for batch in batches:
            texts, counts = batch.column("text").to_pylist(), []
            for i, text in enumerate(texts):
                spans = all_spans(text or "", model)
                counts.append(len(spans))
                if spans:
                    parts, at = [], 0
                    for a, b, *_ in spans:
                        if a >= at:
                            parts += [text[at:a], mark]
                        at = max(at, b)
                    texts[i] = "".join(parts) + text[at:]
            columns = [pa.array(texts, pa.string()) if c == "text" else batch.column(c) for c in names]
            yield pa.RecordBatch.from_arrays([*columns, pa.array(counts, pa.int64())], names=[*names, "n_secrets"])

    kept = docs.select([f"`{c}`" for c in names])
    return kept.mapInArrow(run, extended(kept.schema, "n_secrets long"))


def op10_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = scan(plain(documents(spark, sf_dir), "doc_id", "text")).select("doc_id", "secrets")
    shown = lambda spans: F.concat_ws(",", F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))))
    count = lambda kind: F.size(F.filter("secrets", lambda s: s["kind"] == kind)).cast("long").alias(f"n_{kind}")
    base = F.filter("secrets", lambda s: s["kind"] != "grammar")
    return found.select("doc_id", *[count(k) for k in KINDS], F.sha2(shown(base), 256).alias("base_sha256"), shown(F.col("secrets")).alias("spans"))


QUERIES = {"op10_secret_scan": op10_secret_scan}
