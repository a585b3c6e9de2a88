"""Operators over cells and cuboids."""
