"""Training-data operators for very large corpora.

Nothing outside this subpackage imports it.  Each module holds one operator with a
general interface; ``entries`` binds them to the tables of the driver contract.
"""
