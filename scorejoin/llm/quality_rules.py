"""Line-first cleaning: each line is judged by itself, failing lines are removed, and a
document that loses too much of its text is rejected.

Edge cases: a null or empty text has zero counts and fails the base rule; a line without a
word is dropped without counting as loss; repeated lines and windows are counted by exact
64-bit hashes of their bytes; other columns of the input are not read.
"""

from __future__ import annotations

import re
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from . import textkit as tk

# Phrases of page furniture, symbols of the base count, ends of sentences.
BOILERPLATE = ("accept cookies", "all rights reserved", "back to top", "click here", "cookie policy", "enable javascript", "log in", "lorem ipsum", "privacy policy", "read more", "share this", "sign up", "skip to content", "subscribe to our", "terms of service", "terms of use")
SYMBOLS = b"#*$%&|<>"
SENTENCE_END = ".!?:;…\"'”’»)]。！？"


@dataclass(frozen=True)
class LineRules:
    """Limits of the line rules and of the document rule.

    separators: so many of ``|`` make a line navigation if they are as many as a fifth of its words;
    shout_share: share of words ending in two or more of ``!`` ``?`` ``*`` ``#`` ``$`` ``%`` ``&``;
    open_words: a line without a sentence end passes only with so many words;
    kept_share: share of the words that must be left.
    """

    separators: int = 3
    shout_share: float = 0.3
    open_words: int = 4
    kept_share: float = 0.5
    min_words: int = 50
    repeat_share: float = 0.5


_SHOUT = r"[!?*#$%&]{2,}$"
_shout = re.compile(_SHOUT)
_boiler = re.compile("|".join(map(re.escape, BOILERPLATE)))


def line_fault(line: str, rules: LineRules = LineRules()) -> str | None:
    """The rule that the line breaks: navigation, punctuation or boilerplate; None if it passes."""
    words = re.findall(r"[^\x20\x09-\x0D]+", line)
    if not words:
        return None
    bars = line.count("|")
    if bars >= rules.separators and 5 * bars >= len(words):
        return "navigation"
    if len(words) < rules.open_words and words[-1][-1] not in SENTENCE_END:
        return "punctuation"
    if sum(bool(_shout.search(w)) for w in words) > rules.shout_share * len(words):
        return "punctuation"
    if len(words) <= 30 and _boiler.search(line.lower()):
        return "boilerplate"
    return None


def clean_text(text: str, rules: LineRules = LineRules()) -> tuple[str, int]:
    """The text without failing lines, and the number of words removed."""
    kept, lost = [], 0
    for line in text.split("\n"):
        if line_fault(line, rules) is None:
            kept.append(line)
        else:
            lost += len(re.findall(r"[^\x20\x09-\x0D]+", line))
    return "\n".join(kept), lost


_SYMBOL = np.zeros(256, dtype=bool)
_SYMBOL[list(SYMBOLS)] = True


def _per_row(flags: np.ndarray, offs: np.ndarray) -> np.ndarray:
    total = np.zeros(len(flags) + 1, np.int64)
    np.cumsum(flags, out=total[1:])
    return total[offs[1:]] - total[offs[:-1]]


def base_counts(data: np.ndarray, offs: np.ndarray) -> dict[str, np.ndarray]:
    """n_words, word_chars, n_symbols, n_dup_lines and n_repeat_words of each row."""
    n = len(offs) - 1
    w = tk.Words(data, offs, lower=False)
    solid = ~tk.IS_SPACE[data]
    out = {"n_words": w.counts, "word_chars": _per_row(solid & ((data & 0xC0) != 0x80), offs), "n_symbols": _per_row(_SYMBOL[data], offs)}
    starts, ends, rows = tk.spans_of(data != 10, offs)
    filled = np.zeros(len(data) + 1, np.int64)
    np.cumsum(solid, out=filled[1:])
    worded = filled[ends] > filled[starts]
    starts, ends, rows = starts[worded], ends[worded], rows[worded]
    salt = tk.mix(np.arange(1, n + 1, dtype=np.uint64))
    _, first = np.unique(tk.span_hashes(data, starts, ends, lower=False) ^ salt[rows], return_index=True)
    out["n_dup_lines"] = np.bincount(rows, minlength=n) - np.bincount(rows[first], minlength=n)
    h, at = w.windows(3)
    _, group, times = np.unique(h ^ salt[w.rows[at]], return_inverse=True, return_counts=True)
    again = at[times[group] > 1] if len(at) else at
    marked = np.zeros(len(w.rows) + 2, dtype=bool)
    for i in range(3):
        marked[again + i] = True
    out["n_repeat_words"] = np.bincount(w.rows[marked[: len(w.rows)]], minlength=n)
    return out


SCHEMA = "doc_id long, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, lost_words long, base_failed boolean, kept boolean"


def judge(docs: DataFrame, rules: LineRules = LineRules(), with_text: bool = False) -> DataFrame:
    """One row per document with the base counts, the words lost by line cleaning and the
    verdict; ``with_text`` adds the cleaned text. No shuffle: one pass over the rows."""

    def run(batches):
        for batch in batches:
            ids, column = batch.column(0), batch.column(1)
            data, offs = tk.text_bytes(column)
            for i, j in tk.steps(offs):
                part, cut = data[offs[i] : offs[j]], offs[i : j + 1] - offs[i]
                counts = base_counts(part, cut)
                cleaned = [clean_text(t or "", rules) for t in column.slice(i, j - i).to_pylist()]
                lost = np.array([x[1] for x in cleaned], dtype=np.int64)
                n, again = counts["n_words"], counts["n_repeat_words"]
                failed = (n < rules.min_words) | (again > rules.repeat_share * n)
                kept = ~failed & (n - lost >= rules.kept_share * n)
                columns = [ids.slice(i, j - i).cast(pa.int64()), *(pa.array(counts[k].astype(np.int64)) for k in ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")), pa.array(lost), pa.array(failed), pa.array(kept)]
                names = ["doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "lost_words", "base_failed", "kept"]
                if with_text:
                    columns.append(pa.array([x[0] for x in cleaned], pa.string()))
                    names.append("clean_text")
                yield pa.RecordBatch.from_arrays(columns, names)
        tk.release()

    return docs.select("doc_id", "text").mapInArrow(run, SCHEMA + (", clean_text string" if with_text else ""))


_LIST = "[" + ", ".join(f"'{x}'" for x in BOILERPLATE) + "]"
ORACLE = rf"""
WITH t AS (SELECT doc_id, coalesce(text, '') AS text, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS w FROM documents),
lines AS (SELECT doc_id, unnest(string_split(text, chr(10))) AS line FROM t),
judged AS (SELECT doc_id, line, regexp_extract_all(line, '[^\x20\x09-\x0D]+') AS lw, length(line) - length(replace(line, '|', '')) AS bars FROM lines),
faults AS (SELECT doc_id, line, len(lw) AS n,
    (bars >= 3 AND 5 * bars >= len(lw)) OR (len(lw) < 4 AND NOT contains('{SENTENCE_END.replace("'", "''")}', right(lw[-1], 1)))
    OR len(list_filter(lw, lambda x: regexp_matches(x, '{_SHOUT}'))) > 0.3 * len(lw)
    OR (len(lw) <= 30 AND len(list_filter({_LIST}, lambda b: contains(lower(line), b))) > 0) AS bad FROM judged WHERE len(lw) > 0),
by_line AS (SELECT doc_id, sum(CASE WHEN bad THEN n ELSE 0 END) AS lost, count(*) - count(DISTINCT line) AS dup FROM faults GROUP BY doc_id),
wins AS (SELECT doc_id, p, w[p] || ' ' || w[p+1] || ' ' || w[p+2] AS g FROM (SELECT doc_id, w, unnest(range(1, len(w) - 1)) AS p FROM t WHERE len(w) >= 3)),
again AS (SELECT doc_id, p FROM (SELECT doc_id, p, count(*) OVER (PARTITION BY doc_id, g) AS c FROM wins) WHERE c > 1),
marked AS (SELECT doc_id, count(DISTINCT p + o) AS n FROM again, (VALUES (0), (1), (2)) v(o) GROUP BY doc_id),
c AS (SELECT t.doc_id, len(w) AS n_words, coalesce(list_sum(list_transform(w, lambda x: length(x))), 0) AS word_chars,
    length(text) - length(regexp_replace(text, '[#*$%&|<>]', '', 'g')) AS n_symbols, coalesce(dup, 0) AS n_dup_lines,
    coalesce(marked.n, 0) AS n_repeat_words, coalesce(lost, 0) AS lost_words
    FROM t LEFT JOIN by_line USING (doc_id) LEFT JOIN marked USING (doc_id))
SELECT doc_id, n_words::BIGINT AS n_words, word_chars::BIGINT AS word_chars, n_symbols::BIGINT AS n_symbols, n_dup_lines::BIGINT AS n_dup_lines,
    n_repeat_words::BIGINT AS n_repeat_words, lost_words::BIGINT AS lost_words,
    n_words < 50 OR n_repeat_words > 0.5 * n_words AS base_failed,
    NOT (n_words < 50 OR n_repeat_words > 0.5 * n_words) AND n_words - lost_words >= 0.5 * n_words AS kept
FROM c
"""
