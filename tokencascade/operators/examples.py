"""Worked examples: input and the tokens that each profile must give. Fixed values."""

from __future__ import annotations

#: (profile, text, tokens)
EXAMPLES: tuple[tuple[str, str, tuple[str, ...]], ...] = (
    ("revised", '<a href="x y">', ('<a href="x y">',)),
    ("revised", "<br>", ("<br>",)),
    ("revised", "<a href=x y>", ("<a", "href=x", "y>")),
    ("revised", "max@example.org", ("max@example.org",)),
    ("revised", "max[at]example[dot]org", ("max[at]example[dot]org",)),
    ("submission", "max[at]example[dot]org", ("max", "[", "at", "]", "example", "[", "dot", "]", "org")),
    ("revised", "https://example.org/a-b.c?x=1", ("https://example.org/a-b.c?x=1",)),
    ("revised", "www.example.org/x", ("www.example.org/x",)),
    ("revised", "ImmobilienScout24.de", ("ImmobilienScout24.de",)),
    ("revised", "Ende.Dann", ("Ende.Dann",)),
    ("revised", "bild.jpg", ("bild.jpg",)),
    ("revised", "a/b/bild.jpg", ("a/b/bild.jpg",)),
    ("submission", "a/b/bild.jpg", ("a/b/", "bild.jpg")),
    ("revised", ":'-(", (":'-(",)),
    ("revised", ":p", (":p",)),
    ("revised", ";-)", (";-)",)),
    ("revised", "!:", ("!:",)),
    ("submission", ";-)", (";", "-", ")")),
    ("submission", "!:", ("!", ":")),
    ("revised", "@MimiSchmitz", ("@MimiSchmitz",)),
    ("revised", "#lyrik", ("#lyrik",)),
    ("revised", "*kopfkraatz*", ("*", "kopfkraatz", "*")),
    ("revised", "Thomas&Peter", ("Thomas", "&", "Peter")),
    ("revised", "Taylor&Francis", ("Taylor&Francis",)),
    ("revised", "taylor&francis", ("taylor&francis",)),
    ("submission", "taylor&francis", ("taylor", "&", "francis")),
    ("revised", "deineMutter", ("deine", "Mutter")),
    ("revised", "MySpace", ("MySpace",)),
    ("revised", "emojiQcatFaceWithWrySmile", ("emojiQcatFaceWithWrySmile",)),
    ("revised", "StudentInnen", ("StudentInnen",)),
    ("revised", "d. h.", ("d.", "h.")),
    ("revised", "d.h.", ("d.", "h.")),
    ("revised", "aka cu", ("aka", "cu")),
    ("revised", "altröm. Kunst", ("altröm.", "Kunst")),
    ("revised", "Dipl.-Ing. Wolf", ("Dipl.-Ing.", "Wolf")),
    ("revised", "Ich kaufe ein E.", ("Ich", "kaufe", "ein", "E.")),
    ("revised", "05/15/2016", ("05/", "15/", "2016")),
    ("revised", "2016-05-15", ("2016", "-05", "-15")),
    ("revised", "15.05.2016", ("15.", "05.", "2016")),
    ("revised", "12:30", ("12:30",)),
    ("revised", "3. Mai", ("3.", "Mai")),
    ("revised", "1/2", ("1/2",)),
    ("revised", "80kg", ("80", "kg")),
    ("revised", "-3,5e-7 +2.5", ("-3,5e-7", "+2.5")),
    ("revised", "Was?!?", ("Was", "?!?")),
    ("revised", "--> →", ("-->", "→")),
    ("revised", "``so''", ("``", "so", "''")),
    ("revised", "na... na…", ("na", "...", "na", "…")),
    ("revised", "Herford–Lage–Detmold", ("Herford", "–", "Lage", "–", "Detmold")),
    ("submission", "Herford–Lage–Detmold", ("Herford–Lage–Detmold",)),
    ("revised", "Seiten 3-5", ("Seiten", "3-5")),
    ("revised", "zum.", ("zum", ".")),
    ("revised", "1829/30", ("1829/30",)),
    ("revised", "Muster2007", ("Muster2007",)),
    ("revised", "(S. 8)", ("(", "S.", "8", ")")),
    ("revised", "Brand#13 bei 10.0.0.1, ja.", ("Brand#13", "bei", "10.0.0.1", ",", "ja", ".")),
)

#: (dataset, plant, gold, what the baseline, the submission and the revised rules make of it; None where equal to gold)
PLANTS: tuple[tuple, ...] = (
    ("cmc", "deineMutter", ("deine", "Mutter"), ("deineMutter",), None, None, "camel_part", ""),
    ("cmc", ":'-(", (":'-(",), (":", "'", "-", "("), None, None, "emoticon", ""),
    ("cmc", ";-)", (";-)",), (";", "-", ")"), (";", "-", ")"), None, "emoticon", "E5"),
    ("cmc", "@MimiSchmitz", ("@MimiSchmitz",), None, None, None, "mention", ""),
    ("cmc", "*kopfkraatz*", ("*", "kopfkraatz", "*"), None, None, None, "action_word", ""),
    ("cmc", "Thomas&Peter", ("Thomas", "&", "Peter"), ("Thomas&Peter",), None, None, "symbol", ""),
    ("cmc", "Was?!?", ("Was", "?!?"), ("Was", "?", "!", "?"), None, None, "punct_run", ""),
    ("cmc", "max[at]example[dot]org", ("max[at]example[dot]org",), None, ("max", "[", "at", "]", "example", "[", "dot", "]", "org"), None, "email_obfuscated", "E4"),
    ("cmc", "Ende.Dann", ("Ende", ".", "Dann"), None, ("Ende.Dann",), ("Ende.Dann",), "punct", "E10"),
    ("cmc", "um 12:30 los", ("um", "12:30", "los"), ("um", "12", ":", "30", "los"), None, None, "time", ""),
    ("web", "Herford–Lage–Detmold", ("Herford", "–", "Lage", "–", "Detmold"), ("Herford–Lage–Detmold",), ("Herford–Lage–Detmold",), None, "dash", "E2"),
    ("web", "a/b/bild.jpg", ("a/b/bild.jpg",), ("a/b/bild", ".", "jpg"), ("a/b/", "bild.jpg"), None, "file_name", "E3"),
    ("web", "taylor&francis", ("taylor&francis",), None, ("taylor", "&", "francis"), None, "amp_plus_name", "E6"),
    ("web", "Seiten 3-5", ("Seiten", "3", "-", "5"), None, ("Seiten", "3-5"), ("Seiten", "3-5"), "number", "E7"),
    ("web", "bis zum.", ("bis", "zum."), ("bis", "zum", "."), ("bis", "zum", "."), ("bis", "zum", "."), "abbreviation", "E8"),
    ("web", "am 3. Juli", ("am", "3", ".", "Juli"), None, ("am", "3.", "Juli"), ("am", "3.", "Juli"), "number", "E9"),
    ("web", "Muster2007", ("Muster", "2007"), ("Muster2007",), ("Muster2007",), ("Muster2007",), "number", "E11"),
    ("web", "1829/30", ("1829", "/30"), ("1829/30",), ("1829/30",), ("1829/30",), "fraction", "E12"),
    ("web", "2016-05-15", ("2016", "-05", "-15"), ("2016", "-", "05", "-", "15"), None, None, "date_part", ""),
    ("web", "80kg", ("80", "kg"), ("80kg",), None, None, "unit", ""),
    ("web", "d.h. so", ("d.", "h.", "so"), ("d", ".", "h", ".", "so"), None, None, "abbreviation", ""),
    ("web", "https://example.org/a-b.c", ("https://example.org/a-b.c",), ("https", ":", "//example", ".", "org/a", "-", "b", ".", "c"), None, None, "url", ""),
    ("web", "Mein StudentInnen Rat", ("Mein", "StudentInnen", "Rat"), None, None, None, "internal_i", ""),
    ("cmc", "C&A", ("C&A",), None, None, None, "amp_plus_name", ""),
    ("cmc", "MySpace", ("MySpace",), None, None, None, "camel_name", ""),
    ("cmc", "emojiQcatFaceWithWrySmile", ("emojiQcatFaceWithWrySmile",), None, None, None, "emoji_name", ""),
    ("cmc", "so #lyrik", ("so", "#lyrik"), None, None, None, "hashtag", ""),
    ("cmc", "ja aka nein", ("ja", "aka", "nein"), None, None, None, "netspeak", ""),
    ("cmc", "da --> dort", ("da", "-->", "dort"), ("da", "-", "-", ">", "dort"), None, None, "arrow", ""),
    ("cmc", "na...", ("na", "..."), ("na", ".", ".", "."), None, None, "ellipsis", ""),
    ("cmc", "ja :3", ("ja", ":3"), ("ja", ":", "3"), None, None, "emoticon", ""),
    ("cmc", "xD", ("xD",), None, None, None, "emoticon", ""),
    ("web", "<!-- a --> b", ("<!-- a -->", "b"), ("<", "!", "-", "-", "a", "-", "-", ">", "b"), None, None, "xml_tag", ""),
    ("web", "Prof. Wolf", ("Prof.", "Wolf"), ("Prof", ".", "Wolf"), None, None, "abbreviation", ""),
    ("web", "Dipl.-Ing. Wolf", ("Dipl.-Ing.", "Wolf"), ("Dipl", ".", "-", "Ing", ".", "Wolf"), None, None, "abbreviation", ""),
    ("web", "(so)", ("(", "so", ")"), None, None, None, "bracket", ""),
    ("web", "„so“", ("„", "so", "“"), ("„so“",), None, None, "quote", ""),
    ("web", "'Hallo'", ("'", "Hallo", "'"), None, None, None, "quote", ""),
    ("web", "am 1/2 Tag", ("am", "1/2", "Tag"), None, None, None, "fraction", ""),
    ("web", "-3,5e+7", ("-3,5e+7",), ("-", "3", ",", "5e", "+", "7"), None, None, "number", ""),
    ("web", "bild.jpg", ("bild.jpg",), ("bild", ".", "jpg"), None, None, "file_name", ""),
    ("web", "a@b.de", ("a@b.de",), ("a@b", ".", "de"), None, None, "email", ""),
    ("web", "www.example.org/x", ("www.example.org/x",), ("www", ".", "example", ".", "org/x"), None, None, "url", ""),
    ("web", "shop.example.de", ("shop.example.de",), ("shop", ".", "example", ".", "de"), None, None, "url", ""),
)

#: Classes of the tokens that the revised rules make of a plant, where they are not one token of its class. Fixed values.
CLASSES: dict[str, tuple[str, ...]] = {
    "deineMutter": ("camel_part", "camel_part"), "*kopfkraatz*": ("symbol", "action_word", "symbol"), "Thomas&Peter": ("word", "symbol", "word"),
    "Was?!?": ("word", "punct_run"), "Ende.Dann": ("word",), "um 12:30 los": ("word", "time", "word"), "Herford–Lage–Detmold": ("word", "dash", "word", "dash", "word"),
    "Seiten 3-5": ("word", "word"), "bis zum.": ("word", "word", "punct"), "am 3. Juli": ("word", "ordinal", "word"), "Muster2007": ("word",),
    "2016-05-15": ("date_part",) * 3, "80kg": ("number", "unit"), "d.h. so": ("abbreviation", "abbreviation", "word"), "Mein StudentInnen Rat": ("word", "internal_i", "word"),
    "so #lyrik": ("word", "hashtag"), "ja aka nein": ("word", "netspeak", "word"), "da --> dort": ("word", "arrow", "word"), "na...": ("word", "ellipsis"), "ja :3": ("word", "emoticon"),
    "<!-- a --> b": ("xml_tag", "word"), "Prof. Wolf": ("abbreviation", "word"), "Dipl.-Ing. Wolf": ("abbreviation", "word"), "(so)": ("bracket", "word", "bracket"),
    "„so“": ("quote", "word", "quote"), "'Hallo'": ("quote", "word", "quote"), "am 1/2 Tag": ("word", "fraction", "word"),
}
