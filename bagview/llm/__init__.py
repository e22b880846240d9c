"""Operations on training text, vectors and URLs; nothing else in the library imports this."""
