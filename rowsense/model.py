"""Labels, attribute names and their order."""

#: Fixed: row classes in the order of the published matrices; ties go to the earlier one.
LABELS = ["D", "H", "B", "T", "G", "N", "A"]
#: Fixed: Boolean and discrete cell attributes.
BOOLEANS = ["ISMERGED", "ISBOLD", "ISITALIC", "ISCOLORED", "ISEMPTY", "ISTEXT", "ISNUMERIC", "ISDATE", "ISSHORTTEXT", "ISLONGTEXT", "ISTOTAL", "ISUNDERLINED"]
DISCRETE = ["align", "font", "format"]
#: Fixed: words of aggregate rows; the short list is the attribute's, the long one an option.
TOTAL_WORDS = ["total"]
MORE_TOTAL_WORDS = ["total", "average", "sum"]
#: Optional attributes from tags, where a reader gives them.
TAGS = ["ISTH", "ISTHEAD"]
NUMBER = r"^[(]?[-+]?[$]?([0-9]{1,3}(,[0-9]{3})+|[0-9]+)([.][0-9]+)?%?[)]?$"
DATE = r"^([0-9]{4}-[0-9]{2}-[0-9]{2}|[0-9]{1,2}/[0-9]{1,2}/[0-9]{2,4})$"
