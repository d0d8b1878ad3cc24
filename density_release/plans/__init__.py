"""Query registry and plan inspection."""
