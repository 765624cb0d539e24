import re
from collections import Counter

from conftest import prose
from depkeeper.llm.quality_rules import RepetitionLimits, keep_good, repetition_report

WORD = re.compile(r"[^\x20\x09-\x0D]+")


def inside(words, n):
    grams = Counter(tuple(words[i : i + n]) for i in range(len(words) - n + 1))
    mark = [False] * len(words)
    for i in range(len(words) - n + 1):
        if grams[tuple(words[i : i + n])] > 1:
            mark[i : i + n] = [True] * n
    return mark


def brute(text, limits):
    text = text or ""
    words = WORD.findall(text)
    seen, dup, dup_chars = set(), 0, 0
    for line in text.split("\n"):
        if WORD.search(line):
            if line in seen:
                dup += 1
                dup_chars += sum(map(len, WORD.findall(line)))
            seen.add(line)
    chars = sum(map(len, words))
    repeat = sum(inside(words, 8))
    symbols = sum(c in "#*$%&|<>" for c in text)
    failed = len(words) < 20 or 100 * repeat > 30 * len(words)
    cover = [sum(len(w) for w, m in zip(words, inside(words, n)) if m) / max(chars, 1) for n in limits.ngrams]
    kept = not failed and symbols <= limits.symbols_per_word * len(words) and dup_chars / max(chars, 1) <= limits.line_chars
    kept = kept and all(c <= m for c, m in zip(cover, limits.ngrams.values()))
    return len(words), chars, symbols, dup, repeat, failed, kept, [round(c, 9) for c in cover]


def result(df):
    return sorted((str(r.doc_id), r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words, r.base_failed, r.kept, [round(c, 9) for c in r.coverage]) for r in df.collect())


def test_against_brute_force_on_odd_texts(make_docs, odd_docs):
    some = prose(7, 30)
    docs = odd_docs.unionByName(
        make_docs([(20, f"{some}\n{some}\n{some}"), (21, "x " * 40), (22, "\n".join(["same line here", "other"] * 20)), (23, "a # b | c\r\na # b | c\r\n" + some), (24, some + "\n" + prose(8, 60) + "\n" + some)])
    )
    limits = RepetitionLimits()
    want = sorted((str(r.doc_id), *brute(r.text, limits)) for r in docs.collect())
    assert result(repetition_report(docs)) == want


def test_against_brute_force_on_documents(spark):
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
    limits = RepetitionLimits()
    assert result(repetition_report(docs)) == sorted((str(r.doc_id), *brute(r.text, limits)) for r in docs.collect())


def test_keep_good(odd_docs):
    kept = sorted(str(r.doc_id) for r in repetition_report(odd_docs).where("kept").collect())
    out = keep_good(odd_docs)
    assert out.schema == odd_docs.schema and sorted(str(r.doc_id) for r in out.collect()) == kept
    assert "1" in kept and "4" not in kept and "5" not in kept


def test_empty(make_docs):
    assert repetition_report(make_docs([])).count() == 0 and keep_good(make_docs([])).count() == 0
