"""Relational operators over exactly balanced pieces.

Each sorts once into pieces and then works piece by piece; a key group that
straddles a cut is put right from a boundary table of one row a piece.
"""
