"""The comprehension language: syntax, normal forms, expression compilers and a reference interpreter."""
