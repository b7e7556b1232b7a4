"""Word lists and tables of the engine; all are parameters of the functions that use them."""

# Frequent English words without content; comparatives are among them.
STOP_WORDS = (
    "a about above after again all also am an and any are as at be because been before being below between both but by can could did do does doing down during each few for from "
    "further had has have having he her here hers him his how i if in into is it its itself just me more most my no nor not now of off on once only or other our out over own same "
    "she should so some such than that the their them then there these they this those through to too under until up very was we were what when where which while who whom why will with would you your"
).split()

# Comparative phrases and the operator each stands for, longest first where one begins another.
COMPARATORS = (
    ("less than or equal to", "<="), ("greater than or equal to", ">="), ("more than or equal to", ">="), ("no more than", "<="), ("no less than", ">="), ("not more than", "<="),
    ("not less than", ">="), ("does not exceed", "<="), ("not exceed", "<="), ("fewer than", "<"), ("less than", "<"), ("lower than", "<"), ("smaller than", "<"), ("greater than", ">"),
    ("higher than", ">"), ("larger than", ">"), ("more than", ">"), ("at most", "<="), ("at least", ">="), ("up to", "<="), ("not equal to", "!="), ("other than", "!="), ("equal to", "="),
    ("equals", "="), ("exceeds", ">"), ("above", ">"), ("over", ">"), ("below", "<"), ("under", "<"), ("default value is", "default"), ("default is", "default"), ("defaults to", "default"),
)
#: These say equal only right before a value, and only where nothing above is said.
WEAK_COMPARATORS = (("set to", "="), ("to", "="), ("is", "="), ("of", "="))

# English number words.
NUMBER_WORDS = "one two three four five six seven eight nine ten eleven twelve thirteen fourteen fifteen sixteen seventeen eighteen nineteen twenty".split()

# Unit words, the base unit of their kind, and the factor to it.
UNITS = (
    ("b", "byte", 1), ("byte", "byte", 1), ("bytes", "byte", 1), ("kb", "byte", 1 << 10), ("kilobytes", "byte", 1 << 10), ("mb", "byte", 1 << 20), ("megabytes", "byte", 1 << 20),
    ("gb", "byte", 1 << 30), ("gigabytes", "byte", 1 << 30), ("tb", "byte", 1 << 40), ("terabytes", "byte", 1 << 40), ("ms", "second", 0.001), ("milliseconds", "second", 0.001),
    ("s", "second", 1), ("seconds", "second", 1), ("minutes", "second", 60), ("hours", "second", 3600), ("days", "second", 86400), ("units", "unit", 1),
)

#: A small general dictionary of the project's own: word, synonym.
GENERAL_SYNONYMS = (("small", "little"), ("large", "big"), ("old", "aged"), ("new", "recent"), ("ring", "loop"), ("anvil", "block"), ("rod", "bar"), ("plate", "sheet"), ("error", "fault"), ("stalls", "hangs"))
