"""Normalising text: case, white space, punctuation, stop words, look-alikes, Unicode to ASCII."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

# Characters drawn alike, each with the letter it stands for.
LOOK_ALIKE = ("0134578@$!|áàâäãéèêëíìîïóòôöõúùûüũñç", "oleastbasiiaaaaaeeeeiiiiooooouuuuunc")
# Frequent function words of the four languages of the given tables.
STOP_WORDS = {
    "en": "a an and are as at be by for from has have he in is it its of on or she that the they this to was were will with you".split(),
    "fr": "au aux avec ce ces dans de des du elle en est et eux il je la le les leur lui mais me ne nos on ou par pas pour que qui sa se ses son sur un une".split(),
    "de": "als am an auf aus bei das dem den der des die ein eine er es für im in ist mit nicht sich sie und von zu".split(),
    "es": "al como con de del el en es la las lo los no para por que se sin su un una y".split(),
}
EVERY_STOP_WORD = sorted({w for ws in STOP_WORDS.values() for w in ws})


def clean(c: Column, *, lower: bool = True, punct: bool = True, squeeze: bool = True) -> Column:
    c = F.lower(c) if lower else c
    c = F.regexp_replace(c, r"[^\p{L}\p{N}\s]+", " ") if punct else c
    return F.trim(F.regexp_replace(c, r"\s+", " ")) if squeeze else c


def fold_confusables(c: Column) -> Column:
    """Look-alike characters replaced by the letters they stand for."""
    return F.translate(F.lower(c), *LOOK_ALIKE)


def ascii_only(c: Column) -> Column:
    return F.regexp_replace(c, r"[^\x00-\x7F]", "")


def drop_stop(tokens: Column, lang: Column | None = None, words=None) -> Column:
    """Tokens without stop words: ``words``, or those of the row's language (unknown language: all lists)."""
    every = words if words is not None else EVERY_STOP_WORD

    def stays(t: Column) -> Column:  # over ten literals become a hash set, looked up once a token
        out = ~t.isin(*every) if len(every) else F.lit(True)
        if words is None and lang is not None:
            for code, ws in STOP_WORDS.items():
                out = F.when(lang == code, ~t.isin(*ws)).otherwise(out)
        return out

    return F.filter(tokens, stays)
