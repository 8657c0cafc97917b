"""Operators over pair tables: support, projection, growth, closure, mining, features, measures."""
