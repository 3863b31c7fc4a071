"""Training-data operators (scoring, search, mixing, clean-up, de-duplication, archives).

Nothing outside this subpackage imports it. ``queries`` holds the registered
``opN_*`` queries and their SQL; every other module is one operator with a
general interface of its own.
"""
