"""Other ways of anonymising, for comparison: pseudonyms, suppression, generalisation, condensation, relational checks."""
