"""Points, frames and files."""
