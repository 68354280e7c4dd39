"""Training-data operators: near-duplicates, privacy, filters, scoring, formatting, tokenising.

Nothing outside this package imports it; deleting the folder leaves the rest of the
library whole.  Each module holds one operator with a general interface; `queries`
derives the digest columns that the driver's contracts ask for.
"""
