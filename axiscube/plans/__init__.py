"""Build plans and plan inspection."""
