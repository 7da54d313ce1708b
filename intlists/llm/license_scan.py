"""License scans: exact phrases, and short notices with a bounded number of errors.

Base: places where the words of a phrase stand one after the other. The method:
each notice may be found with up to `errors` edits; cut into `errors` + 1 parts,
at least one part must stand unchanged in any such place (pigeonhole), so one
Aho-Corasick pass over the text finds all seeds. The same count over finer pieces
drops most windows: an edit breaks at most one of disjoint pieces, so all but
`errors` of them must stand near the seed. In the windows left the regex library's
bounded-error matching verifies the notice and reports its span and number of
edits, counted in characters. A window is as long as its notice, so the work is
linear in the number of seeds.

Null and empty texts have no words, labels or spans and a score of 0. Repeated
rows give repeated results, an empty table an empty one; texts are scanned whole;
only the id and text columns are read, so further columns can't clash.
"""

from __future__ import annotations

import re
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from intlists.llm.common import documents, lowered, text_chunks, words_of

#: Exact phrases and their labels.
PHRASES = (("gnu general public license", "gpl"), ("apache license", "apache"), ("cc by", "cc-by"), ("mit license", "mit"))
#: Notices as single-spaced words, their labels and how many edits they bear.
NOTICES = (
    ("licensed under the gnu general public license", "gpl", 4),
    ("licensed under the apache license version 2 0", "apache", 4),
    ("released under the mit license", "mit", 3),
    ("licensed under cc by", "cc-by", 2),
    ("licensed under the mozilla public license", "mpl", 4),
    ("gnu lesser general public license", "lgpl", 3),
    ("redistribution and use in source and binary forms", "bsd", 4),
    ("permission is hereby granted free of charge", "mit", 4),
    ("creative commons attribution", "cc-by", 3),
    ("all rights reserved", "all-rights-reserved", 2),
)
#: Characters of the disjoint pieces that are counted before the costly check.
PIECE = 3
_WORD, _GAP = rb"0-9a-z\x80-\xff", rb"[^0-9a-z\x80-\xff]+"


def _phrase_pattern(phrase: str) -> re.Pattern:
    body = _GAP.join(map(re.escape, phrase.encode().split()))
    return re.compile(rb"(?<![" + _WORD + rb"])" + body + rb"(?![" + _WORD + rb"])")


@lru_cache(maxsize=1)
def _scanner():
    import ahocorasick
    import regex

    seeds: dict[str, list] = {}
    for k, (notice, _, errors) in enumerate(NOTICES):
        cuts = [round(i * len(notice) / (errors + 1)) for i in range(errors + 2)]
        for a, b in zip(cuts, cuts[1:], strict=False):
            seeds.setdefault(notice[a:b], []).append((k, a))
    machine = ahocorasick.Automaton()
    for seed, uses in seeds.items():
        machine.add_word(seed, (len(seed), uses))
    machine.make_automaton()
    checks = [regex.compile(rf"(?e)(?:{regex.escape(n)}){{e<={e}}}") for n, _, e in NOTICES]
    pieces = [[n[i : i + PIECE] for i in range(0, len(n) - PIECE + 1, PIECE)] for n, _, _ in NOTICES]
    return machine, checks, pieces


def fuzzy_notices(text: str) -> list[tuple[int, int, int, int]]:
    """(notice, start, end, edits) in a lower-case text of single-spaced words; ends are
    exclusive. Each seed has a window of the notice's length and its errors; of
    matches of one notice that overlap, the one with the fewest edits counts."""
    machine, checks, pieces = _scanner()
    windows: dict[int, dict[int, int]] = {}
    for end, (length, uses) in machine.iter(text):
        for k, at in uses:
            notice, _, errors = NOTICES[k]
            start = end - length + 1 - at
            # Seeds whose places differ by less than the errors share a window.
            a = max(0, start - errors) // (errors + 1) * (errors + 1)
            windows.setdefault(k, {})[a] = min(len(text), a + len(notice) + 3 * errors + 1)
    found = []
    for k, spans in windows.items():
        errors = NOTICES[k][2]
        best: tuple[int, int, int] | None = None
        for a, b in sorted(spans.items()):
            part = text[a:b]
            if sum(p not in part for p in pieces[k]) > errors:
                continue
            m = checks[k].search(part)
            if not m:
                continue
            new = (a + m.start(), a + m.end(), sum(m.fuzzy_counts))
            if best and new[0] < best[1]:
                best = min(best, new, key=lambda x: (x[2], x[0]))
                continue
            if best:
                found.append((k, *best))
            best = new
        if best:
            found.append((k, *best))
    return found


def scan(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row a document, with `spans` of the fuzzy places: notice, first and last
    word, edits."""
    phrases = [(_phrase_pattern(p), label) for p, label in PHRASES]
    hints = re.compile(b"|".join(sorted({p.encode().split()[-1] for p, _ in PHRASES})))
    span = pa.struct([("notice", pa.string()), ("first_word", pa.int64()), ("last_word", pa.int64()), ("edits", pa.int32())])
    kinds = dict(doc_id=pa.int64(), n_words=pa.int64(), n_base=pa.int64(), first_word=pa.int64(), last_word=pa.int64(), base_labels=pa.string(), labels=pa.string(), score=pa.float64(), spans=pa.list_(span))

    def one(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> tuple:
        raw = data.tobytes()
        places, base = [], set()
        if hints.search(raw):
            for pattern, label in phrases:
                at = [m.start() for m in pattern.finditer(raw)]
                if at:
                    base.add(label)
                    places += np.searchsorted(starts, at).tolist()
        labels, score, spans = set(base), float(bool(base)), []
        text = " ".join([raw[a:b].decode() for a, b in zip(starts.tolist(), ends.tolist(), strict=True)])
        for k, a, b, edits in fuzzy_notices(text):
            notice, label, _ = NOTICES[k]
            labels.add(label)
            score = max(score, 1 - edits / len(notice))
            first = text.count(" ", 0, a)
            spans.append({"notice": notice, "first_word": first, "last_word": first + text.count(" ", a, b), "edits": edits})
        return len(starts), len(places), min(places, default=None), max(places, default=None), ",".join(sorted(base)), ",".join(sorted(labels)), round(score, 6), spans

    def run(batches):
        for batch in batches:
            out: list[tuple] = []
            for _, data, offs in text_chunks(batch.column(1)):
                data = lowered(data)
                starts, ends, first = words_of(data, offs, alnum=True)
                for i in range(len(offs) - 1):
                    own = slice(first[i], first[i + 1])
                    out.append(one(data[offs[i] : offs[i + 1]], starts[own] - offs[i], ends[own] - offs[i]))
            columns = list(zip(*out, strict=True)) or [[]] * 8
            yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(list(c), k) for c, k in zip(columns, list(kinds.values())[1:], strict=True))], names=list(kinds))

    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    return rows.mapInArrow(run, "doc_id bigint, n_words bigint, n_base bigint, first_word bigint, last_word bigint, base_labels string, labels string, score double, spans array<struct<notice:string,first_word:bigint,last_word:bigint,edits:int>>")


def op7_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scan(documents(spark, sf_dir)).drop("spans")


QUERIES = {"op7_license_scan": op7_license_scan}
ORACLE_SQL: dict[str, str] = {}
