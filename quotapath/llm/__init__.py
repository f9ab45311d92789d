"""Training-data operators over documents and pages.

Nothing else in the library imports this subpackage.  Every operator has its own
module; the thin queries that the entry module registers are in ``queries``.

Conventions shared by all operators:

* only the needed columns are selected first, so extra or clashing columns never matter;
* a null text (or html) is the empty text, a null id is an id like any other;
* an empty table gives an empty result with the full schema.
"""
