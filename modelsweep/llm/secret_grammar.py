"""Secret scanning by grammar inference.

1. One pass over every whole text finds the base spans (the contract's patterns). Their credentials are written once.
2. Base values are the labelled credentials, each different one once. A task a kind streams over all of them, STEP at a time in the
   order of their hashes: they are added to the kind's probabilistic automaton, new prefixes of character classes as a tree that hangs
   from its states, and statistically compatible states are merged (red-blue order, Hoeffding bound at ALPHA). Only the merged
   automaton is kept from step to step, so memory doesn't follow the number of values.
3. A second pass scores every candidate by each automaton: mean log2 probability of a character. Candidates are the base spans'
   credentials, scored by their own kind, and all longest runs of the credentials' characters outside base spans, from the least
   labelled length on. One of the latter that reaches the limit of a kind, the LIMIT quantile of all its values' scores
   (in steps of 1 / GRAIN), becomes a span of kind `like_<kind>`. Scores go along with the spans.

Defined results: null text is empty; texts without matches give empty strings; a kind without labelled values adds nothing.
Offsets are code points, ends exclusive; a base span is the whole match. A null id stays null; rows that repeat an id are scanned
each; columns of any name may stand beside; an empty table gives an empty one.
"""

from __future__ import annotations

import functools
import math
import pickle
import re
from collections import defaultdict
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from modelsweep.llm.common import doc_groups, documents, materialise, relieved, small_batches, text_of, utf8

KINDS = ("assign", "access", "hex")
#: The base patterns and the least lengths of what they must hold.
ASSIGN = re.compile(r"""(?ai:(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+))""")
ACCESS = re.compile(r"AKIA[A-Z0-9]+")
HEX = re.compile(r"[0-9a-f]{32,}")  # runs are taken whole, so this equals matching [0-9a-f]+ and dropping short matches
LEAST = {"assign": 8, "access": 16, "hex": 32}
CANDIDATE = re.compile(r"[A-Za-z0-9+/_.=-]{%d,}" % min(LEAST.values()))

STEP = 400
ALPHA = 0.05
LIMIT = 0.05
GRAIN = 1000
STRANGE = 20.0
#: Different candidates whose scores a worker keeps.
CACHE = 1 << 17


def base_spans(text: str) -> list[tuple[int, int, int, str]]:
    """(start, kind number, end, credential), by start and then kind."""
    out = []
    if ":" in text or "=" in text:
        out += [(m.start(), 0, m.end(), m[2]) for m in ASSIGN.finditer(text) if len(m[2]) >= LEAST["assign"]]
    if "AKIA" in text:
        out += [(m.start(), 1, m.end(), m[0]) for m in ACCESS.finditer(text) if len(m[0]) >= LEAST["access"]]
    out += [(m.start(), 2, m.end(), m[0]) for m in HEX.finditer(text)]
    return sorted(out)


def candidates(text: str, base: list[tuple[int, int, int, str]]) -> Iterator[tuple[int, int, str]]:
    """(start, end, string) of the candidates, which are cut where base spans begin and end."""
    at = 0
    for start, end in [*sorted((s, e) for s, _, e, _ in base), (len(text), len(text))]:
        if start > at:
            for m in CANDIDATE.finditer(text, at, start):
                yield m.start(), m.end(), m[0]
        at = max(at, end)


# --- automata ---------------------------------------------------------------------------------------------------------


def symbols(value: str) -> str:
    """Character classes: 9 digits, f and z lower case to f and above, F and Z upper case; other signs stand for themselves."""
    return "".join("9" if c.isdigit() else ("f" if c <= "f" else "z") if c.islower() else ("F" if c <= "F" else "Z") if c.isupper() else c for c in value)


class Automaton:
    """A probabilistic automaton merged from a prefix tree, which can go on to learn from more values."""

    def __init__(self, values: list[str], alpha: float = ALPHA):
        self.next: list[dict[str, int]] = [{}]
        self.seen, self.ends, self.states = [0], [0], 1
        self.by: list[dict[str, int]] = [defaultdict(int)]
        self.slack = math.sqrt(0.5 * math.log(2 / alpha))
        self.learn(values)

    def learn(self, values: list[str]) -> None:
        """Add values: what the states don't know yet hangs from them as trees, which are then merged."""
        for v in values:
            self._add(symbols(v))
        self._merge()
        self.alphabet = len({c for moves in self.by for c in moves}) + 1

    def _add(self, word: str) -> None:
        at = 0
        for c in word:
            self.seen[at] += 1
            self.by[at][c] += 1
            if c not in self.next[at]:
                self.next[at][c] = len(self.next)
                self.next.append({})
                self.seen.append(0)
                self.ends.append(0)
                self.by.append(defaultdict(int))
            at = self.next[at][c]
        self.seen[at] += 1
        self.ends[at] += 1

    def _differ(self, a: int, na: int, b: int, nb: int) -> bool:
        return abs(a / na - b / nb) > self.slack * (1 / math.sqrt(na) + 1 / math.sqrt(nb))

    def _compatible(self, a: int, b: int) -> bool:
        todo = [(a, b)]
        while todo:
            x, y = todo.pop()
            nx, ny = self.seen[x], self.seen[y]
            if not nx or not ny:
                continue
            if self._differ(self.ends[x], nx, self.ends[y], ny) or any(self._differ(self.by[x].get(c, 0), nx, self.by[y].get(c, 0), ny) for c in {*self.by[x], *self.by[y]}):
                return False
            todo += [(self.next[x][c], self.next[y][c]) for c in self.next[y] if c in self.next[x] and self.next[x][c] != self.next[y][c]]
        return True

    def _fold(self, a: int, b: int) -> None:
        """Add the tree under b to a."""
        todo = [(a, b)]
        while todo:
            x, y = todo.pop()
            self.seen[x] += self.seen[y]
            self.ends[x] += self.ends[y]
            for c, n in self.by[y].items():
                self.by[x][c] += n
            for c, child in self.next[y].items():
                if c in self.next[x]:
                    todo.append((self.next[x][c], child))
                else:
                    self.next[x][c] = child

    def _merge(self) -> None:
        red = list(range(self.states))  # those of earlier steps stay
        while blue := [(r, c, self.next[r][c]) for r in red for c in sorted(self.next[r]) if self.next[r][c] not in red]:
            parent, c, state = max(blue, key=lambda x: (self.seen[x[2]], -x[2]))
            for r in red:
                if self._compatible(r, state):
                    self.next[parent][c] = r
                    self._fold(r, state)
                    break
            else:
                red.append(state)
        number = {r: i for i, r in enumerate(red)}
        self.next = [{c: number[x] for c, x in self.next[r].items()} for r in red]
        self.seen, self.ends, self.by, self.states = [self.seen[r] for r in red], [self.ends[r] for r in red], [self.by[r] for r in red], len(red)

    def score(self, value: str) -> float:
        """Mean log2 probability of the value's characters and its end. A value that takes a move never seen is no word of the
        automaton: it gets the mean so far, less STRANGE."""
        at, total, word = 0, 0.0, symbols(value)
        for i, c in enumerate(word, 1):
            n = self.seen[at] + self.alphabet * 0.01
            total += math.log2((self.by[at].get(c, 0) + 0.01) / n)
            if c not in self.next[at]:
                return total / i - STRANGE
            at = self.next[at][c]
        total += math.log2((self.ends[at] + 0.01) / (self.seen[at] + self.alphabet * 0.01))
        return total / (len(word) + 1)


def labelled(src: DataFrame) -> DataFrame:
    """Written once: kind (its number) and value of every base span."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            found = {(k, v) for t in b.column("text").to_pylist() for _, k, _, v in base_spans(t)}
            yield pa.RecordBatch.from_arrays([pa.array([k for k, _ in found], pa.int32()), pa.array([v for _, v in found], pa.string())], names=["kind", "value"])

    return materialise(src.select("text").mapInArrow(relieved(run), "kind int, value string"), "secrets")


def learn(values: DataFrame) -> dict[str, tuple[Automaton, float]]:
    """Automaton and limit by kind, from all base values."""
    values = materialise(values.distinct(), "values")
    spark = values.sparkSession

    def grow(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        grown: dict[int, Automaton] = {}
        held: dict[int, list[str]] = defaultdict(list)

        def fold(kind: int) -> None:
            more = sorted(held.pop(kind))
            if kind in grown:
                grown[kind].learn(more)
            else:
                grown[kind] = Automaton(more)

        for b in batches:
            for kind, value in zip(b.column("kind").to_pylist(), b.column("value").to_pylist(), strict=True):
                held[kind].append(value)
                if len(held[kind]) == STEP:
                    fold(kind)
        for kind in sorted(held):
            fold(kind)
        if grown:
            yield pa.RecordBatch.from_arrays([pa.array(list(grown), pa.int32()), pa.array([pickle.dumps(a) for a in grown.values()], pa.binary())], names=["kind", "automaton"])

    dealt = values.repartitionById(len(KINDS), F.col("kind")).sortWithinPartitions(F.xxhash64("value"), "value")
    found = {KINDS[k]: pickle.loads(a) for k, a in dealt.mapInArrow(relieved(grow), "kind int, automaton binary").collect()}
    shared = spark.sparkContext.broadcast(found)

    def scores(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            at = [math.floor(GRAIN * shared.value[KINDS[k]].score(v)) for k, v in zip(b.column("kind").to_pylist(), b.column("value").to_pylist(), strict=True)]
            yield pa.RecordBatch.from_arrays([b.column("kind"), pa.array(at, pa.int64())], names=["kind", "at"])

    by_kind: dict[str, list[tuple[int, int]]] = defaultdict(list)
    for kind, at, n in values.select("kind", "value").mapInArrow(relieved(scores), "kind int, at long").groupBy("kind", "at").count().collect():
        by_kind[KINDS[kind]].append((at, n))
    out = {}
    for kind, counts in sorted(by_kind.items()):
        left = int(LIMIT * (sum(n for _, n in counts) - 1))  # values under the limit
        for at, n in sorted(counts):
            if left < n:
                break
            left -= n
        out[kind] = (found[kind], at / GRAIN)
    return out


def secrets(docs: DataFrame) -> DataFrame:
    """A row a document: doc_id, spans array<struct<start, kind, end, score>>, base spans first to last, added ones among them."""
    small_batches(docs.sparkSession)
    src = docs.select(docs["doc_id"].cast("long").alias("id"), text_of(docs).alias("text"))
    models = docs.sparkSession.sparkContext.broadcast(learn(labelled(src)))
    kind = "doc_id long, spans array<struct<start:int,kind:string,end:int,score:double>>"
    one = pa.list_(pa.struct([("start", pa.int32()), ("kind", pa.string()), ("end", pa.int32()), ("score", pa.float64())]))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        learned, order = models.value, {k: i for i, k in enumerate([*KINDS, *(f"like_{k}" for k in KINDS)])}

        @functools.lru_cache(CACHE)
        def best(value: str) -> tuple[str, float] | None:
            """The kind whose limit the value passes by most, and its score."""
            margin, k, score = max((s - limit, k, s) for k, (a, limit) in learned.items() for s in [a.score(value)])
            return (k, score) if margin >= 0 else None

        for b in batches:
            _, at = utf8(b.column("text"))
            for i, j in doc_groups(at):
                out = []
                for t in b.column("text").slice(i, j - i).to_pylist():
                    base = base_spans(t)
                    spans = [{"start": x, "kind": KINDS[k], "end": e, "score": learned[KINDS[k]][0].score(v)} for x, k, e, v in base]
                    if learned:
                        spans += [{"start": x, "kind": f"like_{got[0]}", "end": e, "score": got[1]} for x, e, v in candidates(t, base) if (got := best(v))]
                    out.append(sorted(spans, key=lambda s: (s["start"], order[s["kind"]])))
                yield pa.RecordBatch.from_arrays([b.column("id").slice(i, j - i), pa.array(out, one)], names=["doc_id", "spans"])

    return src.mapInArrow(relieved(run), kind)


def op5_secret_scan(spark, sf_dir: str) -> DataFrame:
    spans = secrets(documents(spark, sf_dir))
    base = F.filter("spans", lambda s: s["kind"].isin(*KINDS))
    joined = lambda a: F.array_join(F.transform(a, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ",")
    count = lambda k: F.size(F.filter("spans", lambda s: s["kind"] == k)).cast("long").alias(f"n_{k}")
    return spans.select("doc_id", *[count(k) for k in KINDS], F.sha2(joined(base).cast("binary"), 256).alias("base_sha256"), joined(F.col("spans")).alias("spans"), F.array_join(F.transform("spans", lambda s: F.format_string("%.4f", s["score"])), ",").alias("scores"))
