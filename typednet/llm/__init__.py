"""Training-data operators: ten batch operators over documents, pages, benchmark items and chats.

Nothing else in the library imports this subpackage.
"""
