"""Operators over messages, bags, events and ranked lists."""
