"""Secret scanning with one deterministic automaton for all rules.

The rule regexes are parsed, joined into one nondeterministic automaton, determinised by subset construction and
minimised by partition refinement. One pass over the bytes of a text finds the earliest end of a match of any rule;
only there a reversed automaton of that rule finds the leftmost start and a forward one the longest end.
Matches are leftmost, longest and not overlapping for each rule. A rule must be such that of two overlapping matches
the one that starts first also has the first possible end; all rules here are.
"""

from __future__ import annotations

from collections import defaultdict, deque
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import DataFrame

from tallykeep.llm import common

common.ship(__name__)


@dataclass(frozen=True)
class Rule:
    """A match of pattern takes its text; with counted it counts only if it matches that too (longer runs kept out of the joint automaton, where their counters would multiply its states)."""

    kind: str
    pattern: str
    counted: str | None = None
    base: bool = True


#: The kinds and their patterns. counted: the pattern of the matches that count.
RULES = (
    Rule("assign", r"""(?i:password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?[A-Za-z0-9+/_.=-]+""", r"""(?i:password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?[A-Za-z0-9+/_.=-]{6,}"""),
    Rule("access", r"AKIA[A-Z0-9]+", r"AKIA[A-Z0-9]{16,}"),
    Rule("hex", r"[0-9a-f]{24,}"),
    Rule("pem", r"-----BEGIN [A-Z ]*PRIVATE KEY-----", base=False),
    Rule("forge", r"gh[opsur]_[A-Za-z0-9]+", r"gh[opsur]_[A-Za-z0-9]{36,}", False),
    Rule("chat", r"xox[abprs]-[A-Za-z0-9-]+", r"xox[abprs]-[A-Za-z0-9-]{10,}", False),
)


class Syntax:
    """A parser of byte regexes: literals, \\xHH, classes, groups, |, ? * + {m} {m,} {m,n}, and (?i:...) groups."""

    def __init__(self, text: str):
        self.text, self.at, self.fold = text, 0, False

    def peek(self) -> str:
        return self.text[self.at : self.at + 1]

    def take(self) -> str:
        self.at += 1
        return self.text[self.at - 1]

    def choice(self) -> tuple:
        parts = [self.sequence()]
        while self.peek() == "|":
            self.take()
            parts.append(self.sequence())
        return ("or", parts) if len(parts) > 1 else parts[0]

    def sequence(self) -> tuple:
        parts = []
        while self.peek() not in ("", "|", ")"):
            parts.append(self.repeated(self.atom()))
        return ("seq", parts)

    def atom(self) -> tuple:
        c = self.take()
        if c == "(":
            was = self.fold
            if self.text.startswith("?i:", self.at):
                self.at, self.fold = self.at + 3, True
            inner = self.choice()
            if self.take() != ")":
                raise ValueError("unbalanced group")
            self.fold = was
            return inner
        return ("set", self.cased(self.members() if c == "[" else {self.byte(c)}))

    def byte(self, c: str) -> int:
        if c != "\\":
            return ord(c)
        c = self.take()
        if c == "x":
            self.at += 2
            return int(self.text[self.at - 2 : self.at], 16)
        return ord(c)

    def members(self) -> set[int]:
        found: set[int] = set()
        while (c := self.take()) != "]":
            low = self.byte(c)
            if self.peek() == "-" and self.text[self.at + 1] != "]":
                self.take()
                found.update(range(low, self.byte(self.take()) + 1))
            else:
                found.add(low)
        return found

    def cased(self, found: set[int]) -> frozenset[int]:
        if self.fold:
            found = found | {b ^ 32 for b in found if chr(b).isalpha()}
        return frozenset(found)

    def repeated(self, part: tuple) -> tuple:
        while (c := self.peek()) and c in "?*+{":
            self.take()
            if c == "{":
                end = self.text.index("}", self.at)
                low, comma, high = self.text[self.at : end].partition(",")
                self.at = end + 1
                least, most = int(low), (int(high) if high else None) if comma else int(low)
            else:
                least, most = {"?": (0, 1), "*": (0, None), "+": (1, None)}[c]
            part = ("rep", part, least, most)
        return part


class Net:
    """A nondeterministic automaton with empty moves."""

    def __init__(self):
        self.empty: dict[int, set[int]] = defaultdict(set)
        self.moves: dict[int, list[tuple[frozenset[int], int]]] = defaultdict(list)
        self.size = 0

    def new(self) -> int:
        self.size += 1
        return self.size - 1

    def add(self, node: tuple, start: int) -> int:
        """Adds node behind start; returns where it ends."""
        if node[0] == "set":
            end = self.new()
            self.moves[start].append((node[1], end))
            return end
        if node[0] == "seq":
            for part in node[1]:
                start = self.add(part, start)
            return start
        if node[0] == "or":
            end = self.new()
            for part in node[1]:
                own = self.new()
                self.empty[start].add(own)
                self.empty[self.add(part, own)].add(end)
            return end
        _, part, least, most = node
        for _ in range(least):
            start = self.add(part, start)
        if most is None:
            loop = self.new()
            self.empty[start].add(loop)
            self.empty[self.add(part, loop)].add(loop)
            return loop
        end = self.new()
        for _ in range(most - least):
            self.empty[start].add(end)
            start = self.add(part, start)
        self.empty[start].add(end)
        return end

    def closure(self, states) -> frozenset[int]:
        found, todo = set(states), list(states)
        while todo:
            for x in self.empty[todo.pop()] - found:
                found.add(x)
                todo.append(x)
        return frozenset(found)

    def reversed(self, start: int, end: int) -> tuple["Net", int, int]:
        back = Net()
        back.size = self.size
        for a, bs in list(self.empty.items()):
            for b in bs:
                back.empty[b].add(a)
        for a, moves in list(self.moves.items()):
            for on, b in moves:
                back.moves[b].append((on, a))
        return back, end, start


def determinised(net: Net, start: int, accepts: dict[int, int], floating: bool) -> tuple[list[list[int]], list[int]]:
    """Subset construction, then minimisation. (next state for each state and byte, accept bits of each state); state 0 starts, -1 is no state. floating: a match may start anywhere."""
    first = net.closure([start])
    numbers, todo, table = {first: 0}, deque([first]), []
    while todo:
        at, row = todo.popleft(), []
        targets: list[set[int]] = [set() for _ in range(256)]
        for x in at:
            for on, y in net.moves[x]:
                for b in on:
                    targets[b].add(y)
        known: dict[frozenset[int], int] = {}
        for b in range(256):
            key = frozenset(targets[b])
            if key not in known:
                to = net.closure(key | ({start} if floating else set()))
                if not to:
                    known[key] = -1
                else:
                    if to not in numbers:
                        numbers[to] = len(numbers)
                        todo.append(to)
                    known[key] = numbers[to]
            row.append(known[key])
        table.append(row)
    bits = [0] * len(numbers)
    for states, i in numbers.items():
        for x in states & accepts.keys():
            bits[i] |= accepts[x]
    return minimised(table, bits)


def minimised(table: list[list[int]], bits: list[int]) -> tuple[list[list[int]], list[int]]:
    block, count = list(bits), -1
    while True:
        keys: dict[tuple, int] = {}
        block = [keys.setdefault((block[i], *(block[x] if x >= 0 else -1 for x in row)), len(keys)) for i, row in enumerate(table)]
        if len(keys) == count:
            break
        count = len(keys)
    rows: list[list[int]] = [[] for _ in range(count)]
    out = [0] * count
    for i, row in enumerate(table):
        if not rows[block[i]]:
            rows[block[i]] = [block[x] if x >= 0 else -1 for x in row]
            out[block[i]] = bits[i]
    return rows, out


class Scanner:
    def __init__(self, rules: tuple[Rule, ...] = RULES):
        self.rules = rules
        joint, start, accepts = Net(), None, {}
        start = joint.new()
        self.ahead, self.behind = [], []
        for i, rule in enumerate(rules):
            tree = Syntax(rule.pattern).choice()
            own = joint.new()
            joint.empty[start].add(own)
            accepts[joint.add(tree, own)] = 1 << i
            one, whole = Net(), {}
            begin = one.new()
            end = one.add(tree, begin)
            whole[end] = 1
            if rule.counted:
                other = one.new()
                one.empty[begin].add(other)
                whole[one.add(Syntax(rule.counted).choice(), other)] = 2
            self.ahead.append(linked(*determinised(one, begin, whole, False)))
            plain = Net()
            begin = plain.new()
            back, begin, end = plain.reversed(begin, plain.add(tree, begin))
            self.behind.append(linked(*determinised(back, begin, {end: 1}, False)))
        self.table, self.bits = determinised(joint, start, accepts, True)
        self.start = linked(self.table, self.bits)

    def spans(self, data: bytes) -> list[tuple[int, int, int]]:
        """(start, rule, end) in bytes."""
        found: list[tuple[int, int, int]] = []
        done = [0] * len(self.rules)
        state, rest = self.start, iter(data)
        for c in rest:
            state = state[c]
            if state[256]:
                at, hits = len(data) - rest.__length_hint__(), state[256]
                for r in range(len(done)):
                    if hits >> r & 1 and at > done[r]:
                        self.confirm(data, r, at, done, found)
        found.sort()
        return found

    def confirm(self, data: bytes, r: int, at: int, done: list[int], found: list) -> None:
        state, start, i = self.behind[r], None, at
        while i > done[r]:
            i -= 1
            state = state[data[i]]
            if state is None:
                break
            if state[256]:
                start = i
        if start is None:
            return
        state, end, counts = self.ahead[r], at, False
        for i in range(start, len(data)):
            state = state[data[i]]
            if state is None:
                break
            if state[256]:
                end, counts = i + 1, bool(state[256] & 2)
        done[r] = end
        if counts or not self.rules[r].counted:
            found.append((start, r, end))


def linked(table: list[list[int]], bits: list[int]) -> list:
    """The transition arrays as lists that hold the next lists; entry 256 has the accept bits."""
    rows: list[list] = [[] for _ in table]
    for row, to, b in zip(rows, table, bits):
        row.extend(rows[x] if x >= 0 else None for x in to)
        row.append(b)
    return rows[0]


def scan_batches(rules: tuple[Rule, ...]):
    kinds = [r.kind for r in rules]
    base = [r.base for r in rules]

    def run(batches):
        common.task_of("secrets")
        scanner = common.process_cache(f"scanner-{hash(rules)}", lambda: Scanner(rules))  # built once in a process
        for batch in batches:
            texts = batch.column(1).cast(pa.binary()).to_pylist()
            rows = []
            for data in texts:
                spans = scanner.spans(data or b"")
                if spans and not data.isascii():
                    places = {x: len(data[:x].decode("utf-8", "replace")) for s in spans for x in (s[0], s[2])}
                    spans = [(places[a], r, places[b]) for a, r, b in spans]
                rows.append([(r, a, b) for a, r, b in spans])
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), pa.array([[{"kind": kinds[r], "start": a, "end": b, "base": base[r]} for r, a, b in x] for x in rows], SPANS)], ["doc_id", "found"]
            )

    return run


SPANS = pa.list_(pa.struct([("kind", pa.string()), ("start", pa.int64()), ("end", pa.int64()), ("base", pa.bool_())]))


def find_secrets(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """(doc_id, found: array of (kind, start, end, base)) for every row; positions in code points, end exclusive, by start and then rule.

    Null and empty texts: no spans. Repeated rows give repeated rows; null ids stay null; other columns are not read.
    """
    kind = docs.schema[id_col].dataType.simpleString()
    rows = docs.select(docs[id_col].alias("doc_id"), docs[text_col].alias("text"))
    return rows.mapInArrow(common.tidy(scan_batches(rules)), f"doc_id {kind}, found array<struct<kind:string,start:bigint,end:bigint,base:boolean>>")



def kind_sql(kind: str, pattern: str, counts: str) -> str:
    """DuckDB SQL: starts and ends of the matches, from the lengths of matches and of what lies between."""
    lengths = f"list_transform(regexp_extract_all(text, '{pattern}'), lambda x: length(x))"
    gaps = f"list_transform(string_split_regex(text, '{pattern}'), lambda x: length(x))"
    return f"""SELECT doc_id, '{kind}' AS kind, UNNEST(range(1, len(m) + 1)) AS i, m, g, {counts} AS counts FROM (SELECT doc_id, text, {lengths} AS m, {gaps} AS g FROM documents WHERE text IS NOT NULL)"""


ASSIGN_SQL = RULES[0].pattern.replace("'", "''").replace("[A-Za-z0-9+/_.=-]+", "([A-Za-z0-9+/_.=-]+)")
EXTRA_SQL = {"pem": RULES[3].pattern, "forge": r"gh[opsur]_[A-Za-z0-9]+", "chat": r"xox[abprs]-[A-Za-z0-9-]+"}
SPANS_SQL = f"""
WITH k AS ({kind_sql("assign", ASSIGN_SQL, f"list_transform(regexp_extract_all(text, '{ASSIGN_SQL}', 1), lambda x: length(x) >= 6)")}
UNION ALL {kind_sql("access", "AKIA[A-Z0-9]+", "list_transform(m, lambda x: x >= 20)")}
UNION ALL {kind_sql("hex", "[0-9a-f]+", "list_transform(m, lambda x: x >= 24)")}
UNION ALL {kind_sql("pem", EXTRA_SQL["pem"], "list_transform(m, lambda x: true)")}
UNION ALL {kind_sql("forge", EXTRA_SQL["forge"], "list_transform(m, lambda x: x >= 40)")}
UNION ALL {kind_sql("chat", EXTRA_SQL["chat"], "list_transform(m, lambda x: x >= 15)")}),
s AS (SELECT doc_id, kind, CAST(list_sum(g[1:i]) + coalesce(list_sum(m[1:i - 1]), 0) AS BIGINT) AS a, m[i] AS n,
      list_position(['assign', 'access', 'hex', 'pem', 'forge', 'chat'], kind) AS o FROM k WHERE counts[i]),
j AS (SELECT doc_id, count(*) FILTER (kind = 'assign') AS n_assign, count(*) FILTER (kind = 'access') AS n_access, count(*) FILTER (kind = 'hex') AS n_hex,
      string_agg(kind || ':' || a || ':' || (a + n), ',' ORDER BY a, o) FILTER (o <= 3) AS base, string_agg(kind || ':' || a || ':' || (a + n), ',' ORDER BY a, o) AS spans FROM s GROUP BY doc_id)
SELECT d.doc_id, coalesce(n_assign, 0) AS n_assign, coalesce(n_access, 0) AS n_access, coalesce(n_hex, 0) AS n_hex, sha256(coalesce(base, '')) AS base_sha256, coalesce(spans, '') AS spans
FROM documents d LEFT JOIN j ON d.doc_id = j.doc_id
"""
