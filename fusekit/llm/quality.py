"""Quality rules by suffix-array repetition.

For each text: the suffix array of its words by prefix doubling, the longest common prefix of
neighbouring suffixes, and from these the maximal repeated word sequences. A repeated sequence that
starts at word i is as long as the larger of the two prefixes that suffix i shares with its neighbours
in the array; it is maximal on the left where that length isn't one less than at i - 1. The spans of
all repeats of at least ``min_repeat`` words are united; a text is rejected when they cover more than
``max_covered`` of its words or when one repeat has more than ``max_longest`` words.

Cases: null or empty text: all counts 0, base_failed true, kept false. A text of one long repeated
word overlaps itself and counts so. Repeated rows are judged one by one, each alike. Extra columns of
the input pass through `judge_texts` unread; an empty table gives an empty result.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from fusekit.llm.blocks import TextBlock, cover, map_chunks, mix, run_sums, text_block, word_hashes, words_of
from fusekit.session import table

SYMBOLS = b"#*$%&|<>"


@dataclass(frozen=True)
class RepetitionRule:
    min_repeat: int = 6
    max_covered: float = 0.4
    max_longest: int = 120
    window: int = 8
    least_words: int = 20
    most_repeated_percent: int = 30


RULE = RepetitionRule()


def suffix_array(symbols: np.ndarray, last: np.ndarray) -> tuple[np.ndarray, list[np.ndarray]]:
    """Order of all suffixes, and the classes of equal windows of 1, 2, 4, ... symbols.

    ``last[i]`` is the end of the text that position i belongs to; symbols of different texts must
    differ. Only suffixes that still tie are sorted again when the window doubles.
    """
    n = len(symbols)
    order = np.argsort(symbols, kind="stable")
    first = np.ones(n, dtype=bool)
    first[1:] = symbols[order[1:]] != symbols[order[:-1]]
    head = np.maximum.accumulate(np.where(first, np.arange(n), 0))
    rank = np.empty(n, dtype=np.int64)
    rank[order] = head
    levels, h = [rank], 1
    while True:
        tied = ~first
        tied[:-1] |= ~first[1:]
        slots = np.flatnonzero(tied)
        if not len(slots):
            return order, levels
        at = order[slots]
        ahead = at + h
        after = np.where(ahead < last[at], rank[np.minimum(ahead, n - 1)] + 1, 0)
        key = rank[at] * np.int64(n + 2) + after
        by = np.argsort(key, kind="stable")
        at, key = at[by], key[by]
        order[slots] = at
        new = np.ones(len(slots), dtype=bool)
        new[1:] = key[1:] != key[:-1]
        first[slots] = new
        rank = rank.copy()
        rank[at] = np.maximum.accumulate(np.where(new, slots, 0))
        levels.append(rank)
        h *= 2


def neighbour_prefixes(order: np.ndarray, levels: list[np.ndarray], last: np.ndarray) -> np.ndarray:
    """Length of the longest common prefix of each suffix in ``order`` with the one before it."""
    n = len(order)
    out = np.zeros(n, dtype=np.int64)
    if n < 2:
        return out
    slots = np.flatnonzero(levels[0][order[1:]] == levels[0][order[:-1]]) + 1
    a, b = order[slots - 1].copy(), order[slots].copy()
    ends, got = last[a], np.zeros(len(slots), dtype=np.int64)
    for level in range(len(levels) - 1, -1, -1):
        rank, ok = levels[level], (a < ends) & (b < ends)
        same = ok & (rank[np.minimum(a, n - 1)] == rank[np.minimum(b, n - 1)])
        step = same.astype(np.int64) << level
        a, b, got = a + step, b + step, got + step
    out[slots] = got
    return out


def longest_repeats(symbols: np.ndarray, last: np.ndarray) -> np.ndarray:
    """For each position the length of the longest sequence from there that occurs again in its text."""
    if not len(symbols):
        return np.zeros(0, np.int64)
    order, levels = suffix_array(symbols, last)
    shared = neighbour_prefixes(order, levels, last)
    best = shared.copy()
    best[:-1] = np.maximum(best[:-1], shared[1:])
    out = np.empty(len(symbols), dtype=np.int64)
    out[order] = best
    return out


def _line_duplicates(block: TextBlock) -> np.ndarray:
    """Lines with a word that equal an earlier line of the same text."""
    data, bounds = block.data, block.bounds
    n_docs = len(block)
    if not len(data):
        return np.zeros(n_docs, np.int64)
    breaks = np.flatnonzero(data == 10)
    start = np.concatenate([bounds[:-1], breaks + 1])
    doc = np.concatenate([np.arange(n_docs), np.searchsorted(bounds, breaks, side="right") - 1])
    by = np.lexsort((start, doc))
    start, doc = start[by], doc[by]
    end = np.empty_like(start)
    end[:-1] = np.where(doc[1:] == doc[:-1], start[1:] - 1, bounds[doc[:-1] + 1])
    end[-1] = bounds[doc[-1] + 1]
    blank = (data == 32) | ((data >= 9) & (data <= 13))
    filled = np.zeros(len(data) + 1, dtype=np.int64)
    np.cumsum(~blank, out=filled[1:])
    with_word = filled[end] > filled[start]
    start, end, doc = start[with_word], end[with_word], doc[with_word]
    from fusekit.llm.blocks import WordBlock

    h = mix(word_hashes(WordBlock(block, start, end, np.zeros(1, np.int64))) + doc.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15))
    _, one = np.unique(h, return_index=True)
    again = np.ones(len(h), dtype=bool)
    again[one] = False
    return np.bincount(doc[again], minlength=n_docs).astype(np.int64)


def measure(block: TextBlock, rule: RepetitionRule = RULE) -> dict[str, np.ndarray]:
    words = words_of(block)
    counts, first = words.counts, words.first
    lead = np.zeros(len(block.data) + 1, dtype=np.int64)
    np.cumsum((block.data & 0xC0) != 0x80, out=lead[1:])
    chars = run_sums(lead[words.end] - lead[words.start], first)
    symbol = np.zeros(256, dtype=np.int64)
    symbol[list(SYMBOLS)] = 1
    n_symbols = run_sums(symbol[block.data], block.bounds)
    last = np.repeat(first[1:], counts)
    repeat = longest_repeats(mix(word_hashes(words) + words.doc.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)), last)
    n = len(repeat)
    places = np.flatnonzero(repeat >= rule.window)
    n_repeat = run_sums(cover(places, places + rule.window, n), first)
    before = np.zeros(n, dtype=np.int64)
    before[1:] = repeat[:-1]
    before[first[:-1][counts > 0]] = 0
    maximal = np.flatnonzero((repeat >= rule.min_repeat) & (before != repeat + 1))
    covered = cover(maximal, maximal + repeat[maximal], n)
    n_covered = run_sums(covered, first)
    longest = np.zeros(len(block), dtype=np.int64)
    np.maximum.at(longest, words.doc, repeat)
    base = (counts < rule.least_words) | (100 * n_repeat > rule.most_repeated_percent * counts)
    good = (n_covered <= rule.max_covered * counts) & (longest <= rule.max_longest)
    return {
        "n_words": counts, "word_chars": chars, "n_symbols": n_symbols, "n_dup_lines": _line_duplicates(block), "n_repeat_words": n_repeat,
        "base_failed": base, "kept": ~base & good, "n_covered_words": n_covered, "longest_repeat": longest,
    }


MEASURES = "n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, base_failed boolean, kept boolean, n_covered_words long, longest_repeat long"


def judge_texts(docs: DataFrame, id_column: str = "doc_id", text_column: str = "text", rule: RepetitionRule = RULE) -> DataFrame:
    """One row for each text: its measures and the verdict. One narrow pass, no shuffle."""

    def each(batch: pa.RecordBatch) -> pa.RecordBatch:
        found = measure(text_block(batch.column(text_column)), rule)
        return pa.RecordBatch.from_arrays([batch.column(id_column), *(pa.array(v) for v in found.values())], names=[id_column, *found])

    kind = docs.schema[id_column].dataType.simpleString()
    return map_chunks(docs.select(id_column, text_column), each, f"`{id_column}` {kind}, {MEASURES}", text_column)


def repeated_spans(docs: DataFrame, id_column: str = "doc_id", text_column: str = "text", rule: RepetitionRule = RULE) -> DataFrame:
    """The united spans of maximal repeats, in words: id, start_word, end_word (exclusive)."""

    def each(batch: pa.RecordBatch) -> pa.RecordBatch:
        words = words_of(text_block(batch.column(text_column)))
        last = np.repeat(words.first[1:], words.counts)
        repeat = longest_repeats(mix(word_hashes(words) + words.doc.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)), last)
        at = np.flatnonzero(repeat >= rule.min_repeat)
        inside = cover(at, at + repeat[at], len(repeat))
        edge = np.zeros(len(inside), dtype=bool)
        edge[words.first[:-1][words.counts > 0]] = True
        begin = np.flatnonzero(inside & (edge | ~np.concatenate([[False], inside[:-1]])))
        end = np.flatnonzero(inside & np.concatenate([edge[1:] | ~inside[1:], [True]])) + 1
        doc = words.doc[begin]
        return pa.RecordBatch.from_arrays([batch.column(id_column).take(pa.array(doc)), pa.array(begin - words.first[doc]), pa.array(end - words.first[doc])], names=[id_column, "start_word", "end_word"])

    kind = docs.schema[id_column].dataType.simpleString()
    return map_chunks(docs.select(id_column, text_column), each, f"`{id_column}` {kind}, start_word long, end_word long", text_column)


def kept_rows(docs: DataFrame, rule: RepetitionRule = RULE) -> DataFrame:
    """The rows of ``docs`` that pass, all columns kept, judged in the same pass (no join back)."""
    names = docs.columns

    def each(batch: pa.RecordBatch) -> pa.RecordBatch:
        return batch.filter(pa.array(measure(text_block(batch.column("text")), rule)["kept"]))

    return map_chunks(docs, each, docs.schema, "text").select(*names)


def op10_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return judge_texts(table(spark, sf_dir, "documents")).drop("n_covered_words", "longest_repeat")


_WORDS = r"regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')"


def _windows(size: int, name: str) -> str:
    """Words covered by windows of ``size`` words that occur twice or more in their text."""
    return f"""
{name}_w AS (SELECT doc_id, i, w, list_slice(w, i, i + {size} - 1) AS s FROM d, unnest(range(1, len(w) - {size} + 2)) AS r(i)),
{name}_r AS (SELECT doc_id, i FROM (SELECT doc_id, i, count(*) OVER (PARTITION BY doc_id, s) AS c FROM {name}_w) WHERE c > 1),
{name} AS (SELECT doc_id, count(DISTINCT i + o) AS n FROM {name}_r, unnest(range(0, {size})) AS t(o) GROUP BY doc_id)"""


ORACLE = rf"""
WITH d AS (SELECT doc_id, coalesce(text, '') AS t, {_WORDS} AS w FROM documents),
{_windows(RULE.window, "rep")}, {_windows(RULE.min_repeat, "cov")},
k AS (SELECT doc_id, max(l) AS longest FROM (
  SELECT doc_id, {RULE.max_longest + 1} AS l FROM (SELECT doc_id, list_slice(w, i, i + {RULE.max_longest}) AS s FROM d, unnest(range(1, len(w) - {RULE.max_longest} + 1)) AS r(i))
  GROUP BY doc_id, s HAVING count(*) > 1) GROUP BY doc_id),
l AS (SELECT doc_id, sum(c - 1) AS n FROM (SELECT doc_id, line, count(*) AS c FROM (SELECT doc_id, unnest(string_split(t, chr(10))) AS line FROM d)
  WHERE regexp_matches(line, '[^\x20\x09-\x0D]') GROUP BY doc_id, line) GROUP BY doc_id),
m AS (SELECT d.doc_id, len(w)::BIGINT AS n_words, coalesce(list_sum(list_transform(w, lambda x: length(x))), 0)::BIGINT AS word_chars,
  len(regexp_extract_all(t, '[#*$%&|<>]'))::BIGINT AS n_symbols, coalesce(l.n, 0)::BIGINT AS n_dup_lines, coalesce(rep.n, 0)::BIGINT AS n_repeat_words,
  coalesce(cov.n, 0)::BIGINT AS n_covered_words, k.longest IS NOT NULL AS too_long
  FROM d LEFT JOIN l USING (doc_id) LEFT JOIN rep USING (doc_id) LEFT JOIN cov USING (doc_id) LEFT JOIN k USING (doc_id))
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, n_words < {RULE.least_words} OR 100 * n_repeat_words > {RULE.most_repeated_percent} * n_words AS base_failed,
  NOT (n_words < {RULE.least_words} OR 100 * n_repeat_words > {RULE.most_repeated_percent} * n_words) AND n_covered_words <= {RULE.max_covered} * n_words AND NOT too_long AS kept
FROM m"""
