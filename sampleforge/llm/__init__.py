"""Training-data operators: deduplication, scans, scoring, filters and packing.

Nothing outside this subpackage imports it.  Shared rules for every operator:

* a null text is read as the empty text, null ids are kept and never linked;
* only the columns an operator names are read, so extra columns cannot clash;
* words are maximal runs of bytes other than space and ``\\t \\n \\v \\f \\r``;
* an empty table gives an empty result with the same schema.
"""
