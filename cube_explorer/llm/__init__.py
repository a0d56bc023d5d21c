"""Training-data operators: counting, coding, screening, deduplicating and mixing documents.

Nothing outside this subpackage imports it. Each module holds one operator with a general
interface; ``registry`` holds the thin queries and their SQL.
"""
