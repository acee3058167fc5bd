"""Text: tags, words and stems."""

from __future__ import annotations

from collections.abc import Iterator
from functools import lru_cache

import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

TAG, WORD = r"#([\p{L}\p{N}_]+)", r"([\p{L}\p{N}]+)"


def extract_tags(text: Column) -> Column:
    """The distinct tags of a text, in order, in lower case and without the sign."""
    return F.array_distinct(F.regexp_extract_all(F.lower(text), F.lit(TAG), 1))


def tokens(text: Column, max_chars: int | None = None, keep_tags: bool = False) -> Column:
    """The words of a text in lower case; tags are left out unless wanted. Null texts have none."""
    cut = F.substring(text, 1, max_chars) if max_chars else text
    bare = cut if keep_tags else F.regexp_replace(cut, TAG, " ")
    return F.coalesce(F.regexp_extract_all(F.lower(bare), F.lit(WORD), 1), F.array().cast("array<string>"))


class Stemmer:
    """The public suffix-stripping algorithm of 1980 for English words, in its five steps.

    A word is read as consonant and vowel runs; its measure is the number of vowel-consonant turns.
    """

    #: Fixed values of the algorithm: suffixes of steps two, three and four, put longest first below.
    STEP2 = {
        "ational": "ate", "tional": "tion", "enci": "ence", "anci": "ance", "izer": "ize", "abli": "able", "alli": "al", "entli": "ent", "eli": "e", "ousli": "ous",
        "ization": "ize", "ation": "ate", "ator": "ate", "alism": "al", "iveness": "ive", "fulness": "ful", "ousness": "ous", "aliti": "al", "iviti": "ive", "biliti": "ble",
    }
    STEP3 = {"icate": "ic", "ative": "", "alize": "al", "iciti": "ic", "ical": "ic", "ful": "", "ness": ""}
    STEP4 = ("al", "ance", "ence", "er", "ic", "able", "ible", "ant", "ement", "ment", "ent", "ion", "ou", "ism", "ate", "iti", "ous", "ive", "ize")

    STEP2, STEP3 = (dict(sorted(rules.items(), key=lambda rule: -len(rule[0]))) for rules in (STEP2, STEP3))
    STEP4 = tuple(sorted(STEP4, key=len, reverse=True))
    _KINDS = str.maketrans({chr(c): "v" if chr(c) in "aeiou" else "c" for c in range(ord("a"), ord("z") + 1)})

    @classmethod
    def _kinds(cls, word: str) -> str:
        if word.isascii() and word.islower() and word.isalpha() and "y" not in word:
            return word.translate(cls._KINDS)
        out = ""
        for i, c in enumerate(word):
            out += "v" if c in "aeiou" or (c == "y" and i and out[-1] == "c") else "c"
        return out

    @classmethod
    def _measure(cls, stem: str) -> int:
        return cls._kinds(stem).count("vc")

    @classmethod
    def _double(cls, word: str) -> bool:
        return len(word) > 1 and word[-1] == word[-2] and cls._kinds(word)[-1] == "c"

    @classmethod
    def _short_end(cls, word: str) -> bool:
        return cls._kinds(word)[-3:] == "cvc" and word[-1] not in "wxy"

    @classmethod
    def _replaced(cls, word: str, rules: dict[str, str], least: int) -> str:
        for end in rules:
            if word.endswith(end):
                stem = word[: -len(end)]
                return stem + rules[end] if cls._measure(stem) > least else word
        return word

    @classmethod
    def stem(cls, word: str) -> str:
        if len(word) < 3 or not word.isascii() or not word.isalpha():
            return word
        for end, new in (("sses", "ss"), ("ies", "i"), ("ss", "ss"), ("s", "")):
            if word.endswith(end):
                word = word[: -len(end)] + new
                break
        if word.endswith("eed"):
            word = word[:-1] if cls._measure(word[:-3]) > 0 else word
        else:
            for end in ("ed", "ing"):
                if word.endswith(end) and "v" in cls._kinds(word[: -len(end)]):
                    word = word[: -len(end)]
                    if word.endswith(("at", "bl", "iz")):
                        word += "e"
                    elif cls._double(word) and word[-1] not in "lsz":
                        word = word[:-1]
                    elif cls._measure(word) == 1 and cls._short_end(word):
                        word += "e"
                    break
        if word.endswith("y") and "v" in cls._kinds(word[:-1]):
            word = word[:-1] + "i"
        word = cls._replaced(word, cls.STEP2, 0)
        word = cls._replaced(word, cls.STEP3, 0)
        for end in cls.STEP4:
            if word.endswith(end):
                stem = word[: -len(end)]
                if cls._measure(stem) > 1 and (end != "ion" or stem.endswith(("s", "t"))):
                    word = stem
                break
        if word.endswith("e"):
            m = cls._measure(word[:-1])
            if m > 1 or (m == 1 and not cls._short_end(word[:-1])):
                word = word[:-1]
        if word.endswith("ll") and cls._measure(word) > 1:
            word = word[:-1]
        return word


def stems(words: Column) -> Column:
    """The stems of an array of words, one for one; a worker stems each word it meets once.

    Batches stay Arrow arrays: only a batch's different words become Python strings.
    """

    @F.arrow_udf("array<string>")
    def run(batch: pa.Array) -> pa.Array:
        words = batch.flatten().dictionary_encode()
        found = pa.array([None if w is None else _stem(w) for w in words.dictionary.to_pylist()], pa.string()).take(words.indices)
        ends = pc.cumulative_sum(pc.fill_null(pc.list_value_length(batch), 0)).cast(pa.int32())
        return pa.ListArray.from_arrays(pa.concat_arrays([pa.array([0], pa.int32()), ends]), found, mask=pc.is_null(batch))

    return run(words)


@lru_cache(maxsize=1 << 18)
def _stem(word: str) -> str:
    return Stemmer.stem(word)


def stem_vocabulary(words: DataFrame, col: str = "word") -> DataFrame:
    """``word, stem`` for the distinct words of a column; each is stemmed once."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            batch["stem"] = [Stemmer.stem(w) for w in batch["word"]]
            yield batch

    return words.select(F.col(col).alias("word")).where("word is not null").distinct().mapInPandas(run, "word string, stem string")


def stemmed(rows: DataFrame, col: str = "word") -> DataFrame:
    """``rows`` with ``stem`` last, by a join with the stemmed vocabulary."""
    return rows.join(stem_vocabulary(rows, col).withColumnRenamed("word", "_w"), F.col(col) == F.col("_w"), "left").drop("_w")
