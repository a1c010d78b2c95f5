"""Part of logsift."""
