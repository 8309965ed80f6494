"""Methods that the main search is compared with; all but the naive census give the same result."""
