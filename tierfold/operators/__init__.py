"""Rollup methods, their building blocks and the relational operators around them."""
