"""The registered queries by row of the survey, each with its SQL where SQL can say it."""
