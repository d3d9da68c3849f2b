"""Program analysis: attribute roles, split keys, linearity."""
