"""License scans by matching template markup.

A template is text with optional regions, <<beginOptional>> ... <<endOptional>>, and replaceable ones,
<<var;name=...;max=N>> (up to N words). It is compiled into an automaton over word tokens that accepts
a stretch of words when all mandatory wording is there exactly. Plain phrases give base labels at the
places where their words stand consecutively. A text is only walked by an automaton if it holds the
longest mandatory word of its template, which a byte search decides.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass, field

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pathlake.llm.common import release_memory
from pathlake.llm.license_texts import TEMPLATES

# fixed values
PHRASES = {"cc by": "cc-by", "general public license": "gpl", "all rights reserved": "reserved"}
MARK = re.compile(r"<<(.*?)>>", re.S)
# A-Z to a-z; bytes of the class [\x00-\x2F\x3A-\x60\x7B-\x7F] (after lower-casing) to a space
FOLD = bytes(b + 32 if 65 <= b <= 90 else b if 48 <= b <= 57 or 97 <= b <= 122 or b >= 128 else 32 for b in range(256))


def words(text: str) -> list[bytes]:
    """Words of the text: A-Z lower-cased, [^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+ ."""
    return text.encode("utf-8", "surrogatepass").translate(FOLD).split()


@dataclass
class Automaton:
    """States with word edges, free edges (any word) and empty moves; the last state accepts."""

    label: str
    steps: list[dict[bytes, set[int]]] = field(default_factory=list)
    free: list[set[int]] = field(default_factory=list)
    empty: list[set[int]] = field(default_factory=list)
    anchor: bytes = b""

    def state(self) -> int:
        self.steps.append({})
        self.free.append(set())
        self.empty.append(set())
        return len(self.steps) - 1

    def closure(self, states: set[int]) -> set[int]:
        todo, seen = list(states), set(states)
        while todo:
            for k in self.empty[todo.pop()] - seen:
                seen.add(k)
                todo.append(k)
        return seen

    def prepare(self) -> None:
        self.accept = len(self.steps) - 1
        self.start = self.closure({0})
        self.first = {w for k in self.start for w in self.steps[k]}
        self.any_first = any(self.free[k] for k in self.start)

    def match(self, tokens: list[bytes], at: int) -> int:
        """End of the shortest accepted stretch that begins at a token, or -1."""
        states = self.start
        for i in range(at, len(tokens)):
            after = {x for k in states for x in self.steps[k].get(tokens[i], ())} | {x for k in states for x in self.free[k]}
            if not after:
                return -1
            states = self.closure(after)
            if self.accept in states:
                return i + 1
        return -1


def compile_template(label: str, template: str) -> Automaton:
    """A template with unbalanced or unknown marks, or without mandatory words, raises ValueError."""
    own, stack, mandatory, at = Automaton(label), [], [], 0
    here = own.state()
    parts = MARK.split(template)
    for k, part in enumerate(parts):
        if k % 2 == 0:
            for w in words(part):
                after = own.state()
                own.steps[here].setdefault(w, set()).add(after)
                here = after
                if not stack:
                    mandatory.append(w)
        elif part == "beginOptional":
            stack.append(here)
        elif part == "endOptional" and stack:
            after = own.state()
            own.empty[here].add(after)
            own.empty[stack.pop()].add(after)
            here = after
        elif part.startswith("var"):
            most = int(dict(x.split("=", 1) for x in part.split(";")[1:]).get("max", 20))
            chain = [here] + [own.state() for _ in range(most)]
            after = own.state()
            for a, b in zip(chain, chain[1:], strict=False):
                own.free[a].add(b)
            for a in chain:
                own.empty[a].add(after)
            here = after
        else:
            raise ValueError(f"mark <<{part}>> in the template of {label}")
        at += 1
    if stack or not mandatory:
        raise ValueError(f"template of {label} has an open region or no mandatory word")
    own.anchor = max(mandatory, key=len)
    own.prepare()
    return own


class Scanner:
    def __init__(self, phrases: dict[str, str], templates: dict[str, str]):
        self.phrases = [(tuple(words(p)), label) for p, label in phrases.items()]
        self.automata = [compile_template(label, t) for label, t in templates.items()]

    def scan(self, text: str) -> tuple:
        """(n_words, n_base, first_word, last_word, base_labels, labels, score, matches)."""
        folded = text.encode("utf-8", "surrogatepass").translate(FOLD)
        tokens = folded.split()
        places, base, more = [], set(), {}
        for phrase, label in self.phrases:
            if all(w in folded for w in phrase):
                at = -1
                while True:
                    try:
                        at = tokens.index(phrase[0], at + 1)
                    except ValueError:
                        break
                    if tuple(tokens[at : at + len(phrase)]) == phrase:
                        places.append(at)
                        base.add(label)
        for own in self.automata:
            if own.anchor in folded:
                found = ((i, own.match(tokens, i)) for i, w in enumerate(tokens) if own.any_first or w in own.first)
                start, end = next(((i, end) for i, end in found if end >= 0), (0, 0))
                if end:
                    more[own.label] = f"{own.label}:{start}-{end}"
        score = 1.0 if more else 0.5 if base else 0.0
        listed = lambda x: ",".join(sorted(x))
        return len(tokens), len(places), min(places, default=None), max(places, default=None), listed(base), listed(base | set(more)), score, listed(more.values())


ADDED = "n_words long, n_base long, first_word long, last_word long, base_labels string, labels string, score double, matches string"


def scan_licenses(docs: DataFrame, phrases: dict[str, str] | None = None, templates: dict[str, str] | None = None, text_col: str = "text", keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """The columns to keep of each row and what the scan of its whole text found.

    n_base counts all places of base phrases, overlapping ones too; first_word and last_word are null
    without any. labels holds base labels and those of accepted templates. score is 1 if a template is
    accepted, 0.5 if only phrases were found and 0 otherwise. matches lists label:start-end of the first
    stretch of words that each accepted template covers. Null text counts as empty; texts are scanned
    whole, repeated rows give equal rows, and an empty table gives no rows. Columns to keep come first;
    one with the name of an added column is an error.
    """
    if clash := set(keep) & {x.split()[0] for x in ADDED.split(", ")}:
        raise ValueError(f"columns to keep that the scan adds: {', '.join(sorted(clash))}")
    phrases, templates = PHRASES if phrases is None else phrases, TEMPLATES if templates is None else templates
    rows = docs.select(*keep, F.coalesce(F.col(text_col), F.lit("")).alias("_text"))
    names, kinds = [x.split()[0] for x in ADDED.split(", ")], [pa.int64()] * 4 + [pa.string()] * 2 + [pa.float64(), pa.string()]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        scanner = Scanner(phrases, templates)
        for batch in batches:
            for start in range(0, batch.num_rows, 512):
                part = batch.slice(start, 512)
                found = [scanner.scan(t) for t in part.column(part.num_columns - 1).to_pylist()]
                columns = [pa.array([r[k] for r in found], kind) for k, kind in enumerate(kinds)]
                yield pa.RecordBatch.from_arrays([*part.columns[:-1], *columns], names=[*part.schema.names[:-1], *names])
        release_memory()

    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in rows.schema.fields[:-1])
    return rows.mapInArrow(run, f"{schema}, {ADDED}")
