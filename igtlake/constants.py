"""Fixed lists: gloss abbreviations, blacklists, concept classes, resource classes, licences."""

#: Standard category labels of interlinear glossing and what they stand for.
ABBREVIATIONS = {
    "1": "first person", "2": "second person", "3": "third person", "A": "agent-like argument", "ABL": "ablative", "ABS": "absolutive",
    "ACC": "accusative", "ADJ": "adjective", "ADV": "adverbial", "AGR": "agreement", "ALL": "allative", "ANTIP": "antipassive",
    "APPL": "applicative", "ART": "article", "AUX": "auxiliary", "BEN": "benefactive", "CAUS": "causative", "CLF": "classifier",
    "COM": "comitative", "COMP": "complementizer", "COMPL": "completive", "COND": "conditional", "COP": "copula", "CVB": "converb",
    "DAT": "dative", "DECL": "declarative", "DEF": "definite", "DEM": "demonstrative", "DET": "determiner", "DIST": "distal",
    "DISTR": "distributive", "DU": "dual", "DUR": "durative", "ERG": "ergative", "EXCL": "exclusive", "F": "feminine", "FOC": "focus",
    "FUT": "future", "GEN": "genitive", "IMP": "imperative", "INCL": "inclusive", "IND": "indicative", "INDF": "indefinite",
    "INF": "infinitive", "INS": "instrumental", "INTR": "intransitive", "IPFV": "imperfective", "IRR": "irrealis", "LOC": "locative",
    "M": "masculine", "N": "neuter", "NEG": "negation", "NMLZ": "nominalizer", "NOM": "nominative", "OBJ": "object", "OBL": "oblique",
    "P": "patient-like argument", "PASS": "passive", "PFV": "perfective", "PL": "plural", "POSS": "possessive", "PRED": "predicative",
    "PRF": "perfect", "PRS": "present", "PROG": "progressive", "PROH": "prohibitive", "PROX": "proximal", "PST": "past",
    "PTCP": "participle", "PURP": "purposive", "Q": "question particle", "QUOT": "quotative", "RECP": "reciprocal", "REFL": "reflexive",
    "REL": "relative", "RES": "resultative", "S": "single argument", "SBJ": "subject", "SBJV": "subjunctive", "SG": "singular",
    "TOP": "topic", "TR": "transitive", "VOC": "vocative",
}

#: The concept classes above the nouns of part names.
NOUN_CLASS = {"anvil": "tool", "bolt": "fastener", "gear": "device", "gizmo": "device", "plate": "fastener", "ring": "fastener", "rod": "tool", "widget": "device"}
UPPER_CHAIN = ["artifact", "object", "entity"]
#: A wrong subclass edge and a cycle of two, put in to show that they do no harm.
MISUSE_EDGES = [("fastener", "bad"), ("loop_a", "loop_b"), ("loop_b", "loop_a"), ("tool", "loop_a")]
#: Mentions that a recogniser links wrongly (a title that is a common contraction).
MENTION_BLACKLIST = ["don't"]
TITLE_CONCEPTS = {"don't": "title:song"}
#: Ancestors that help no query: the wrong edge, the loop, the upper chain, imported classifications.
ANCESTOR_BLACKLIST = ["bad", "loop_a", "loop_b", "object", "entity"]
ANCESTOR_BLACKLIST_PREFIXES = ["type:", "brand:"]

#: The published table of resource classes (class, unlabeled grade, labeled grade, example, languages, percent of total).
RESOURCE_CLASSES = [(5, 7), (4, 18), (3, 28), (2, 19), (1, 222), (0, 2191)]

ALLOWED_LICENSES = ["CC-BY-4.0"]
SNAPSHOT = "v1"
SEGMENTS = ["AUTOMOBILE", "BUILDING", "FURNITURE", "HOUSEHOLD", "MACHINERY"]
#: ISO 639-1 to 639-3 of the documents' languages.
ISO3 = {"en": "eng", "de": "deu", "es": "spa", "fr": "fra"}
GLOSS_TAG = "en-x-lgr"
VOCABULARY = "https://example.org/igt/vocab#"
BASE = "https://example.org/igt/"
