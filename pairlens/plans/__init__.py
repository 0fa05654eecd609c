"""Discovery, upkeep under change, state and sessions."""
