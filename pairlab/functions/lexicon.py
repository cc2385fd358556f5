"""Word lists of the rule annotator. They are small closed classes and stop words, not a trained
model: tags made with them are approximate, and ``annotate`` takes a model-backed engine instead."""

from __future__ import annotations

#: Closed-class words, lower-cased, by coarse tag.
CLOSED = {
    "DET": "the a an this that these those every each some any no der die das ein eine einen einem den dem des le la les un une du el los las una unos unas".split(),
    "ADP": "of in on at by for with from to into over under between through during against about after before without within along across near von mit bei aus nach für auf über unter zu de dans sur pour par avec sans en con sin para por desde hasta".split(),
    "CCONJ": "and or but nor yet und oder aber et ou mais y o pero".split(),
    "SCONJ": "because although while if when since unless whether weil wenn dass que quand puisque porque cuando".split(),
    "PRON": "i you he she it we they me him her us them his its their our your who which what ich du er sie es wir ihr je tu il elle nous vous ils elles yo tú él ella nosotros ellos se".split(),
    "AUX": "is are was were be been being am has have had do does did will would can could may might shall should must ist sind war waren hat haben wird est sont était ont sera es son era ha han".split(),
    "PART": "not 's nicht ne pas".split(),
    "ADV": "very too also only just never always often here there now then quite rather sehr auch hier dort très aussi ici là muy también aquí".split(),
}
SYMBOLS = list("%$+=<>|*#&@~^€£§°")
#: One letter for each tag; sentences are tagged as strings of these.
LETTER = {"NOUN": "N", "PROPN": "P", "CCONJ": "C", "SCONJ": "S", "VERB": "V", "SYM": "Y", "NUM": "M", "ADP": "A", "ADJ": "J", "DET": "D", "PRON": "R", "AUX": "X", "PART": "T", "ADV": "B", "PUNCT": "U"}
ADVERB_END, VERB_END, ADJECTIVE_END = ["ly"], "ing ed ize ise ify".split(), "ous ful ive able ible al ic ish less".split()

#: Stop words that vote for a sentence's language.
STOP_WORDS = {
    "en": "the of and to in is that for it with as was on are by this".split(),
    "de": "der die und das den von zu mit ist des auf für im dem nicht ein".split(),
    "fr": "le les et des du une est dans pour que qui sur par au ou aux".split(),
    "es": "el los las del una por con para que su como es al lo más y".split(),
}

#: Examples of words that can't be depicted, and two that the given tables hold.
BLOCKLIST = ["url", "sarcasm", "confusion", "worthless", "license"]

#: Frequent words that count as familiar.
FAMILIAR = (
    "the of and to in a is it that for on with as was are by this be at from or an have not you he she they we his her its all one two can had but what when were there"
    " if out so up said do time some them other than then now look only come over think also back after use how our work first well way even new want because any these give day most us"
).split()

#: Words that end the name of an organisation.
ORG_WORDS = ["inc", "ltd", "gmbh", "company", "museum", "university", "supplier", "customer"]
#: Place names used by the given tables' nations and regions.
PLACES = (
    "africa america asia europe algeria argentina brazil canada egypt ethiopia france germany india indonesia iran iraq japan jordan kenya"
    " morocco mozambique peru china romania vietnam russia nation region"
).split()

LICENSE_NOTE = "CC BY-SA 4.0; changes: captions filtered and annotated, images normalised"
