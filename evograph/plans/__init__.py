"""The query language, the whole workflow, and the registered queries with their SQL."""
