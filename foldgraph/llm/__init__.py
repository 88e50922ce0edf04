"""Training-data operators: each works on whole tables and is registered as ``opN_<name>``.

Nothing outside this folder imports it.  ``registry`` lists the queries and their SQL.
"""
