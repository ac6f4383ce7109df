"""License scans: exact phrases, and a fuzzy search for short notices.

A notice of m characters with an error budget of k is cut into k + 1 parts; wherever it stands with at most k
errors, one part stands exactly (pigeonhole). All parts of all notices go into one automaton that reads each text
once; around every seed the `regex` library verifies the whole notice with bounded errors and gives its span.

Only a notice's prose may have errors. Its numbers and its short codes, which tell one license from another, have to
stand as they are and as whole words, no other number may stand within, and a version that goes on (2 0 1 for 2 0)
is another version.

Defined results: a null text counts as empty (no words, null places, empty labels, score 0); overlapping seeds of
one notice are verified once per window; of equal spans the one with fewer errors is kept; repeated rows are
scanned alike; columns other than id and text are not read.
"""

from __future__ import annotations

import functools
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lakecatalog.llm.common import lower_ascii, record_batch, slices

WORD = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
#: Phrases whose exact places are counted, with their labels.
PHRASES = {"gnu general public license": "gpl", "apache license": "apache", "cc by": "cc-by", "mit license": "mit"}
#: Labels and their short notices, in words of the scan (lower case, without marks), parted by bars.
TABLE = """
gpl-3.0: this work is licensed under the gnu general public license version 3 | gnu general public license version 3 | gnu general public license v3 | gnu gpl version 3 | gnu gpl v3
gpl-2.0: this work is licensed under the gnu general public license version 2 | gnu general public license version 2 | gnu general public license v2 | gnu gpl version 2 | gnu gpl v2
gpl: this program is free software you can redistribute it and or modify it under the terms of the gnu general public license
lgpl: gnu lesser general public license | gnu library general public license
lgpl-2.1: gnu lesser general public license version 2 1 | gnu lesser general public license v2 1
lgpl-3.0: gnu lesser general public license version 3 | gnu lesser general public license v3
agpl: gnu affero general public license
agpl-3.0: gnu affero general public license version 3 | gnu affero general public license v3
apache-2.0: licensed under the apache license version 2 0 | apache license version 2 0 | apache license 2 0 | apache software license 2 0
apache-1.1: licensed under the apache license version 1 1 | apache license version 1 1 | apache software license version 1 1
mit: released under the mit license | licensed under the mit license | permission is hereby granted free of charge to any person obtaining a copy of this software
cc-by-4.0: licensed under cc by 4 0 | creative commons attribution 4 0 international
cc-by-3.0: licensed under cc by 3 0 | creative commons attribution 3 0 unported
cc-by-sa-4.0: licensed under cc by sa 4 0 | creative commons attribution sharealike 4 0 international
cc-by-sa-3.0: licensed under cc by sa 3 0 | creative commons attribution sharealike 3 0 unported
cc-by-nc-4.0: licensed under cc by nc 4 0 | creative commons attribution noncommercial 4 0 international
cc-by-nc-3.0: licensed under cc by nc 3 0 | creative commons attribution noncommercial 3 0 unported
cc-by-nd-4.0: licensed under cc by nd 4 0 | creative commons attribution noderivatives 4 0 international
cc-by-nc-sa-4.0: licensed under cc by nc sa 4 0 | creative commons attribution noncommercial sharealike 4 0 international
cc-by-nc-nd-4.0: licensed under cc by nc nd 4 0 | creative commons attribution noncommercial noderivatives 4 0 international
cc-by: this work is licensed under a creative commons attribution license
cc0-1.0: cc0 1 0 universal | creative commons zero v1 0 universal
public-domain: dedicated to the public domain | this work is in the public domain
bsd: redistribution and use in source and binary forms with or without modification are permitted
bsd-2-clause: licensed under the bsd 2 clause license | bsd 2 clause license
bsd-3-clause: licensed under the bsd 3 clause license | bsd 3 clause license
mpl: this source code form is subject to the terms of the mozilla public license
mpl-2.0: this source code form is subject to the terms of the mozilla public license v 2 0 | mozilla public license version 2 0 | mozilla public license 2 0
epl-2.0: eclipse public license version 2 0 | eclipse public license 2 0 | eclipse public license v2 0
epl-1.0: eclipse public license version 1 0 | eclipse public license 1 0 | eclipse public license v1 0
isc: permission to use copy modify and or distribute this software for any purpose | licensed under the isc license
unlicense: this is free and unencumbered software released into the public domain
zlib: this software is provided as is without any express or implied warranty in no event will the authors be held liable
boost-1.0: boost software license version 1 0
artistic-2.0: the artistic license 2 0
wtfpl: do what the fuck you want to public license
"""
NOTICES = {notice.strip(): label for label, _, all_ in (line.partition(": ") for line in TABLE.strip().splitlines()) for notice in all_.split("|")}
#: Words that tell one license from another, besides all words with a digit.
CODES = frozenset("cc by nc nd sa mit bsd isc gpl lgpl agpl apache mozilla eclipse lesser library affero sharealike noncommercial noderivatives".split())
ERROR_SHARE = 0.06
RESULT = "doc_id {kind}, n_words long, n_base long, first_word long, last_word long, base_labels string, labels string, score double, spans array<struct<label:string,start:int,end:int,errors:int>>"
SPANS = pa.list_(pa.struct([("label", pa.string()), ("start", pa.int32()), ("end", pa.int32()), ("errors", pa.int32())]))


def budget(notice: str, share: float = ERROR_SHARE) -> int:
    return int(len(notice) * share)


def seeds(notice: str, errors: int) -> list[tuple[int, str]]:
    """errors + 1 consecutive parts of nearly equal length, with their offsets."""
    cuts = [len(notice) * i // (errors + 1) for i in range(errors + 2)]
    return [(a, notice[a:b]) for a, b in zip(cuts, cuts[1:])]


def numbers(text: str) -> list[str]:
    return [w for w in text.split() if any(c.isdigit() for c in w)]


def pattern(notice: str, errors: int, escape) -> str:
    """Runs of prose with up to `errors` errors each, codes and numbers as whole words; a last number does not go on."""
    runs: list[tuple[bool, list[str]]] = []
    for word in notice.split():
        fixed = word in CODES or bool(numbers(word))
        if runs and runs[-1][0] == fixed:
            runs[-1][1].append(word)
        else:
            runs.append((fixed, [word]))
    parts = [rf"(?<![^ ]){escape(' '.join(w))}(?![^ ])" if fixed else rf"(?:{escape(' '.join(w))}){{e<={errors}}}" for fixed, w in runs]
    tail = [bool(numbers(w)) for w in notice.split()[-2:]]
    # 2 0 1 is not 2 0, and 3 1 is not 3, but 3 0 is
    goes_on = "" if not tail[-1] else r"(?! [0-9]{1,2}(?![^ ]))" if all(tail) else r"(?! [1-9][0-9]?(?![^ ]))"
    return "(?b)" + " ".join(parts) + goes_on


class Scanner:
    """Holds the automaton and the patterns of one set of notices; one for each worker."""

    def __init__(self, notices: dict[str, str], share: float = ERROR_SHARE):
        import ahocorasick
        import regex

        self.phrases = [(f" {p} ", label) for p, label in PHRASES.items()]
        self.notices = [(n, label, budget(n, share)) for n, label in notices.items()]
        self.patterns = [regex.compile(pattern(n, k, regex.escape)) for n, _, k in self.notices]
        self.automaton = ahocorasick.Automaton()
        found: dict[str, list[tuple[int, int]]] = {}
        for i, (n, _, k) in enumerate(self.notices):
            for at, part in seeds(n, k):
                found.setdefault(part, []).append((i, at))
        for part, uses in found.items():
            self.automaton.add_word(part, (len(part), uses))
        self.automaton.make_automaton()
        self.verify = functools.lru_cache(maxsize=1 << 14)(self._verify)

    def _verify(self, i: int, window: str) -> tuple[int, int, int] | None:
        notice, _, k = self.notices[i]
        at = 0
        while hit := self.patterns[i].search(window, at):
            errors = sum(hit.fuzzy_counts)
            if errors <= k and numbers(hit[0]) == numbers(notice):
                return hit.start(), hit.end(), errors
            at = hit.start() + 1
        return None

    def fuzzy(self, joined: str) -> list[tuple[str, int, int, int]]:
        """label, start, end (characters of `joined`) and errors of every notice found; no overlaps of one notice, and none
        within a longer one of its label."""
        windows: dict[int, list[list[int]]] = {}
        for end, (size, uses) in self.automaton.iter(joined):
            for i, at in uses:
                n, _, k = self.notices[i]
                start = end - size + 1 - at
                # with what stands beside it: a blank before and a number after
                a, b = max(0, start - k - 1), min(len(joined), start + len(n) + k + 4)
                runs = windows.setdefault(i, [])
                if runs and abs(a - runs[-1][0]) <= 2 * k:  # the same place shifted by at most the budget
                    runs[-1][:] = min(runs[-1][0], a), max(runs[-1][1], b)
                else:
                    runs.append([a, b])
        out = []
        for i, runs in windows.items():
            _, label, _ = self.notices[i]
            reach = -1
            for a, b in sorted(runs):
                a = max(a, reach)
                while a < b and (hit := self.verify(i, joined[a:b])):
                    out.append((label, a + hit[0], a + hit[1], hit[2]))
                    a = reach = a + max(hit[1], 1)
        kept: list[tuple[str, int, int, int]] = []
        for hit in sorted(set(out), key=lambda x: (x[1], -x[2], x[0], x[3])):
            if not any(hit[0] == x[0] and hit[2] <= x[2] for x in kept):  # within a longer one of its label
                kept.append(hit)
        return kept

    def scan(self, text: str | None) -> tuple:
        words = WORD.findall(lower_ascii(text)) if text else []
        joined = f" {' '.join(words)} "
        places, labels, n_base = [], set(), 0
        for phrase, label in self.phrases:
            at = joined.find(phrase)
            while at >= 0:
                n_base += 1
                labels.add(label)
                places.append(at)
                at = joined.find(phrase, at + 1)
        found = self.fuzzy(joined) if words else []
        number = lambda at: joined.count(" ", 0, at + 1) - 1
        first, last = (number(min(places)), number(max(places))) if places else (None, None)
        score = 1.0 if places else max((1.0 - e / max(1, b - a) for _, a, b, e in found), default=0.0)
        spans = [{"label": label, "start": number(a + (joined[a] == " ")), "end": number(b - 1) + (joined[b - 1] != " "), "errors": e} for label, a, b, e in found]
        return len(words), n_base, first, last, ",".join(sorted(labels)), ",".join(sorted(labels | {x[0] for x in found})), max(0.0, score), spans


def scan(docs: DataFrame, *, doc_id: str = "doc_id", text: str = "text", notices: dict[str, str] | None = None, error_share: float = ERROR_SHARE) -> DataFrame:
    """One row per row of docs; `spans` has the notices' words from `start` up to `end`. No shuffle."""
    schema = pa.schema([("n_words", pa.int64()), ("n_base", pa.int64()), ("first_word", pa.int64()), ("last_word", pa.int64()), ("base_labels", pa.string()), ("labels", pa.string()), ("score", pa.float64()), ("spans", SPANS)])
    used = NOTICES if notices is None else notices

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        scanner = Scanner(used, error_share)
        for batch in batches:
            found = [scanner.scan(x) for (texts,) in slices(iter([batch.select([1])])) for x in texts]
            own = record_batch(schema, [list(c) for c in zip(*found)] if found else [[]] * len(schema))
            yield pa.RecordBatch.from_arrays([batch.column(0), *own.columns], names=["doc_id", *schema.names])

    kind = docs.schema[doc_id].dataType.simpleString()
    return docs.select(F.col(doc_id).alias("doc_id"), F.col(text).alias("text")).mapInArrow(run, RESULT.format(kind=kind))
