"""Methods to compare with, in designs of our own."""
