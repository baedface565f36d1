"""Word lists: small, fixed, and broadcast as literals or tiny tables."""

DETERMINERS = ("a", "an", "the")
RELATIVES = ("that", "which", "who")
#: pronoun -> gender, number, semantic class
PRONOUNS = {
    "it": ("neuter", "singular", "thing"), "its": ("neuter", "singular", "thing"),
    "he": ("masculine", "singular", "person"), "him": ("masculine", "singular", "person"), "his": ("masculine", "singular", "person"),
    "she": ("feminine", "singular", "person"), "her": ("feminine", "singular", "person"),
    "they": (None, "plural", None), "them": (None, "plural", None),
}
SPEECH = ("say", "says", "said", "tell", "tells", "told")
FUNCTION_WORDS = (*SPEECH, "of", "from", "to", "in", "on", "at", "by", "for", "with", "and", "or", "but", "is", "was", "were", "are", "be", "as", "bought", "made", "shipped", "placed", "late")
#: head noun -> synonym set
SYNSETS = {"gizmo": "device", "widget": "device", "bolt": "fastener", "rod": "fastener", "gear": "wheel", "ring": "wheel"}
#: modifier -> contrast class
CONTRASTS = {"red": "colour", "blue": "colour", "large": "size", "small": "size", "hot": "temperature", "cold": "temperature", "new": "age", "old": "age"}
THING_HEADS = ("gear", "gizmo", "plate", "rod", "ring", "bolt", "widget", "anvil")
STOP_WORDS = (*DETERMINERS, "of", "from", "to", "in", "and")
