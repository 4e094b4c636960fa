"""Part of pagesieve."""
