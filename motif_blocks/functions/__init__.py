"""User-defined functions, each a slower double of a native form, for parity checks and for users of the Python surface."""
