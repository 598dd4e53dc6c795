"""Counting, association, scoring, extraction, adaptation and evaluation."""
