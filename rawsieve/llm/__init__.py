"""Training-data operators: ten corpus operators beside the raw-filtering engine.

Nothing outside this subpackage imports it. Every operator selects the columns
it needs by name first, so extra columns of any name pass by unharmed.
"""
